"""Copies of records made where chunks are put together, against records copied before they are sorted."""

import random

import pyarrow as pa
import pytest

from nestpath.sources import builders as B

DATA = "/root/testdata/sf0.001"


@pytest.mark.parametrize("seed", range(12))
def test_records_of_a_key_are_repeated_together(seed):
    rng = random.Random(seed)
    keys = sorted((rng.randint(0, 3), rng.choice([1, 1, 1, rng.randint(1, 40)])) for _ in range(rng.randint(0, 120)))
    rows = [(-1, 0, "<é>"), *((a, b, rng.choice(["", "x", "yé"]) * rng.randint(0, 9) + str(i)) for i, (a, b) in enumerate(keys)), (B.END, 0, "</é>")]
    want = [x for *_, x in sorted((a, b, c, i, x) for i, (a, b, x) in enumerate(rows) for c in range(3 if 0 <= a < B.END else 1))]
    batches, i = [], 0
    while i < len(rows):
        n = rng.choice([1, 2, 7, 50])
        a, b, x = zip(*rows[i : i + n])
        batches.append(pa.RecordBatch.from_arrays([pa.array(x), pa.array(a), pa.array(b)], names=["payload", "k0", "k1"]))
        i += n
    assert [x for b in B.copied(iter(batches), 3, rng.choice([1, 30, 1 << 20])) for x in b.column(0).to_pylist()] == want


def test_copies_give_the_document_of_copied_records_without_sorting_them(spark):
    before = B.fragment_chunks(B.catalog(spark, DATA, 3), 4, 1 << 14)
    after = B.fragment_chunks(B.catalog(spark, DATA), 4, 1 << 14, copies=3)
    text = lambda df: "".join(r["text"] for r in df.orderBy("chunk_no").collect())
    assert text(before) == text(after)
    records = B.catalog(spark, DATA).where("payload like '<order>%'").count()
    assert text(after).count("<order>") == 3 * records
