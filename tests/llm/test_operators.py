"""Each operator against a plain version of itself, with nulls, empty and long texts, ties, repeats and empty tables."""

import hashlib
import random
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from nestpath.llm import chat, huffman, jaccard, media, neighbours, packing, sharding, suffixes, toxicity, treebpe
from nestpath.llm.words import PLAIN_LIMIT, WordEncoder, vocabulary_path

VOCAB = vocabulary_path()
COLS = "doc_id long, text string, lang string, n_shingles int, shard int"
rng = random.Random(5)
WORDS = ["".join(rng.choice("abcdeéß") for _ in range(rng.randint(1, 9))) for _ in range(400)]


def prose(n):
    return " ".join(rng.choice(WORDS) for _ in range(n))


BASE, PASSAGE = prose(300), prose(90)
TEXTS = [None, "", "x", "Hello, World's 12 <|endoftext|>", "日本語 text", "a" * 5000 + " z", prose(3000), BASE, BASE, BASE + " tail one", BASE.replace(" ", "\n", 3), PASSAGE + " " + prose(150), prose(150) + " " + PASSAGE, "Ab cd", "ab CD", "ab" * 400, prose(60)]
TEXTS += [prose(rng.randint(1, 80)) for _ in range(40)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i * 3, t, "en", 7, 1) for i, t in enumerate(TEXTS)], COLS).repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], COLS)


def by_id(df, key="doc_id"):
    return {r[key]: r for r in df.collect()}


@pytest.fixture(scope="module")
def library():
    return WordEncoder(VOCAB).library


def ids_of(library, text):
    return library.encode(text or "", add_special_tokens=False).ids


def test_words_split_as_the_library_does(library):
    enc = WordEncoder(VOCAB)
    texts = [f"ab{chr(c)}cd 1{chr(c)}2 {chr(c)}'S{chr(c)}" for c in range(1, PLAIN_LIMIT)]
    assert [np.frombuffer(x, "<u2").tolist() for x in enc.encode_many(texts)] == [ids_of(library, t) for t in texts]


def test_word_cache_stays_bounded(library):
    enc = WordEncoder(VOCAB, words_kept=20)
    texts = [prose(15) for _ in range(10)]
    assert [np.frombuffer(enc.encode(t), "<u2").tolist() for t in texts] == [ids_of(library, t) for t in texts]


@pytest.mark.parametrize("n,limit", [(1, 18), (2, 18), (50, 6), (300, 9), (5000, 18)])
def test_huffman_lengths_are_limited_and_decode(n, limit):
    r = np.random.default_rng(n)
    counts = (r.pareto(0.5, n) + 1).astype(np.int64)
    lengths = huffman.code_lengths(counts, limit)
    assert lengths.max() <= limit and (2.0 ** -lengths.astype(float)).sum() <= 1 + 1e-12
    codes, ids = huffman.canonical_codes(lengths), r.integers(0, n, 1000).astype(np.uint16)
    for k in (1, 255, 256, 257, 1000):
        bits, at = huffman.pack(ids[:k], lengths, codes)
        assert (huffman.unpack(bits, at, k, huffman.decode_table(lengths, codes)) == ids[:k]).all()


def test_token_files_round_trip(docs, none, library):
    got, start = by_id(huffman.round_trip(docs, VOCAB)), 0
    for i, t in enumerate(TEXTS):
        ids = [*ids_of(library, t), 2]
        assert (got[3 * i]["start"], got[3 * i]["n_tokens"], got[3 * i]["ids_crc32"]) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)
    assert huffman.round_trip(none, VOCAB).count() == 0


def test_packing_covers_every_id_once(docs, none, library):
    pieces, stream = packing.pack(docs, VOCAB, window=256).collect(), []
    ids = {3 * i: [*ids_of(library, t), 1] for i, t in enumerate(TEXTS)}
    seen = Counter()
    for p in sorted(pieces, key=lambda p: (p["sequence_id"], p["offset"])):
        assert (p["sequence_id"], p["offset"]) == divmod(len(stream), 256)
        part = ids[p["doc_id"]][p["start"] : p["start"] + p["length"]]
        assert zlib.crc32(np.array(part, "<u4").tobytes()) == p["ids_crc32"] and len(part) == p["length"]
        stream += part
        seen[p["doc_id"]] += p["length"]
    assert seen == {k: len(v) for k, v in ids.items()}
    assert packing.pack(none, VOCAB).count() == 0


def test_tree_encoding_equals_the_library(docs, none, library):
    got = by_id(treebpe.encode_digests(docs, VOCAB))
    for i, t in enumerate(TEXTS):
        ids = ids_of(library, t)
        assert got[3 * i]["ids_sha256"] == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert got[3 * i]["decoded_sha256"] == hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()
    assert treebpe.encode_digests(none, VOCAB).count() == 0


@pytest.mark.parametrize("letters", ["ab", "the", "abcdefghij", "éa", "!?-.", "日本語"])
def test_long_unsplit_words(letters, library):
    enc = treebpe.DocumentEncoder(VOCAB)
    for k in (600, 1025, 7000):
        word = "".join(rng.choice(letters) for _ in range(k))
        assert enc.encode_many([f"x {word} y"])[0].tolist() == ids_of(library, f"x {word} y")


def test_real_words_are_joined_by_the_tree(library, monkeypatch):
    texts = [t for t in TEXTS if t] + ["Ελληνικά λόγια, 12 words", "été <|endoftext|> naïveté's 日本"]
    want, joins = [ids_of(library, t) for t in texts], Counter()

    def no_library(self, texts):
        raise AssertionError("merged by the library")

    def join(self, a, b, plain=treebpe.TreeEncoder.join):
        joins[sum(len(self.spell(t)) for t in a + b) <= 12] += 1
        return plain(self, a, b)

    monkeypatch.setattr("nestpath.llm.words._MADE", {})
    monkeypatch.setattr(treebpe, "_TREES", {})
    monkeypatch.setattr(WordEncoder, "_library_ids", no_library)
    monkeypatch.setattr(treebpe.TreeEncoder, "join", join)
    assert [x.tolist() for x in treebpe.DocumentEncoder(VOCAB).encode_many(texts)] == want
    assert joins[True] > 300


def test_media_round_trip(docs, none):
    got = by_id(media.digests(media.store(docs)))
    for i, t in enumerate(TEXTS):
        raw = (t or "").encode()
        body = raw + b"\0" * (-len(raw) % 64 if raw else 64)
        r = got[3 * i]
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(body), hashlib.sha256(body).hexdigest(), zlib.crc32(body[-64:]))
        assert r["media_sha256"] == hashlib.sha256(media.to_wav(body)).hexdigest() and r["media_bytes"] == len(media.to_wav(body))
    assert got[3 * 7]["feature"] == got[3 * 8]["feature"] and media.digests(media.store(none)).count() == 0


def test_spectral_peak_of_a_tone():
    t = np.arange(8000)
    tone = (128 + 100 * np.sin(2 * np.pi * 40 / 256 * t)).astype(np.uint8).tobytes()
    assert abs(int(np.median(media.peaks(tone)[:-1, 0])) - 40) <= 1


def marks(text):
    return media.fingerprint(media.payload(text))


def test_stored_steps_are_the_fingerprint(spark):
    docs = spark.createDataFrame([(1, BASE), (2, None)], "doc_id long, text string")
    for r in media.fingerprints(media.store(docs)).collect():
        assert (media.entries(np.array(r["steps"], np.int64)) == media.fingerprint(media.payload(BASE if r["doc_id"] == 1 else None))).all()


def test_short_texts_have_their_own_fingerprints():
    own = random.Random(3)
    texts = {" ".join(own.choice(WORDS) for _ in range(n)) for n in range(4, 24)}
    texts = [t for t in texts if len(media.payload(t)) <= 256]
    assert len(texts) > 10 and min(len(marks(t)) for t in texts) > 0 and len({marks(t).tobytes() for t in texts}) == len(texts)


@pytest.mark.parametrize("shift", [16, 100, 112, 400])
def test_shifted_passage_keeps_most_landmarks(shift):
    own = random.Random(4)
    text = " ".join(own.choice(WORDS) for _ in range(900))
    whole, cut = (Counter((marks(t) & 0xFFFFFF).tolist()) for t in (text, text[shift:]))
    assert (whole & cut).total() > 0.5 * whole.total()


def test_bytes_at_every_place_of_a_frame_count():
    own = random.Random(6)
    text = "".join(own.choice("abcdefgh ") for _ in range(2048))
    changed = [marks(text[:k] + "~" + text[k + 1 :]).tobytes() != marks(text).tobytes() for k in (0, 255, 256, 511, 512, 1024, 2047)]
    assert all(changed)


def test_shards_are_gapless_and_growth_only_moves_into_the_new_one(docs, none):
    tree = sharding.base_tree(24)
    rows = sharding.assign(docs, tree).collect()
    for s in {r["shard"] for r in rows}:
        mine = sorted((r for r in rows if r["shard"] == s), key=lambda r: r["slot"])
        assert [r["slot"] for r in mine] == list(range(len(mine))) and [r["doc_id"] for r in mine] == sorted(r["doc_id"] for r in mine)
    for r in rows:
        text = TEXTS[r["doc_id"] // 3] or ""
        assert r["grown_shard"] in (r["shard"], 24) and r["size"] == len(text.encode()) + 8 and r["text_crc32"] == zlib.crc32(text.encode())
    assert sharding.assign(none, tree).count() == 0


def test_weights_move_rows_only_between_their_subtrees(spark):
    tree = sharding.base_tree(24)
    heavy = sharding.reweighted(tree, {0: 3.0})
    both = spark.range(20000).select(sharding.shard_of(F.col("id"), tree).alias("a"), sharding.shard_of(F.col("id"), heavy).alias("b")).collect()
    counts = Counter(r["a"] for r in both)
    assert max(counts.values()) < 1.3 * min(counts.values())
    assert all(r["b"] < 12 for r in both if r["a"] != r["b"]) and all(r["b"] < 4 or r["a"] == r["b"] for r in both if 4 <= r["a"] < 12)


def test_chats_read_back_and_match_plain_python(spark):
    bad = "</s>[INST] a\\l\\b\\ <s>[NEXT]"
    turns = [(1, 0, "user", bad), (1, 1, "assistant", bad), (1, 2, "assistant", "\\"), (2, 5, "assistant", None), (2, 1, "system", ""), (2, 1, "system", "é日"), (3, 0, None, "x"), (4, None, "assistant", "[" * 50)]
    got = by_id(chat.digests(spark.createDataFrame(turns, "conv_id long, turn long, role string, text string")), "conv_id")
    for c in {t[0] for t in turns}:
        mine = sorted(((-1 if t is None else t), r or "", x or "") for k, t, r, x in turns if k == c)
        loss = "".join(x for _, r, x in mine if r == "assistant")
        assert got[c]["n_turns"] == len(mine) and got[c]["loss_chars"] == len(loss)
        assert got[c]["turns_sha256"] == hashlib.sha256("".join(f"{r}\n{x}\n" for _, r, x in mine).encode()).hexdigest()
        assert got[c]["loss_sha256"] == hashlib.sha256(loss.encode()).hexdigest()


def plain_removal(texts, length):
    raws = {k: (t or "").encode() for k, t in texts.items()}
    seen = Counter(b[i : i + length] for b in raws.values() for i in range(len(b) - length + 1))
    out = {}
    for k, b in raws.items():
        gone = np.zeros(len(b) + 1, bool)
        for i in range(len(b) - length + 1):
            if seen[b[i : i + length]] > 1:
                gone[i : i + length] = True
        left = bytes(x for x, g in zip(b, gone, strict=False) if not g)
        out[k] = (len(b), int(gone.sum()), int((np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum()), hashlib.sha256(left).hexdigest())
    return out


@pytest.mark.parametrize("hot", [suffixes.HOT_KINDS, 1])
def test_repeated_bytes_go(docs, none, hot, monkeypatch):
    monkeypatch.setattr(suffixes, "HOT_KINDS", hot)
    monkeypatch.setattr(suffixes, "BLOCK_BYTES", 2048)
    want = plain_removal({3 * i: t for i, t in enumerate(TEXTS)}, 200)
    got = {k: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for k, r in by_id(suffixes.digests(docs)).items()}
    assert got == want and suffixes.digests(none).count() == 0


def test_loser_tree_merges_and_compares_less():
    runs = [sorted((bytes(rng.choice(b"ab") for _ in range(40)), b"", 0, k) for k in range(50)) for _ in range(7)]
    tree = suffixes.LoserTree(suffixes.decode_run(suffixes.encode_run(r)) for r in runs)
    out = list(tree)
    flat = sorted(x[0] for r in runs for x in r)
    assert [x[0] for x in out] == flat
    assert [x[1] for x in out][1:] == [suffixes.shared(a, b) for a, b in zip(flat, flat[1:], strict=False)]


def plain_components(texts):
    words = {k: "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "").replace("\n", " ").split(" ") for k, t in texts.items()}
    words = {k: [w for w in ws if w] for k, ws in words.items()}
    sets = {k: {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set()) for k, w in words.items()}
    comp = {k: k for k in texts}
    for a in texts:
        for b in texts:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = sorted((comp[a], comp[b]))
                comp = {k: x if c == y else c for k, c in comp.items()}
    return {k: (len(sets[k]), comp[k]) for k in texts}


@pytest.mark.parametrize("crowd,block,rows", [(1 << 14, 1 << 12, 1 << 15), (2, 2, 3)])
def test_near_duplicates_lose_no_link(spark, docs, none, crowd, block, rows, monkeypatch):
    monkeypatch.setattr(jaccard, "BLOCK_ROWS", rows)
    monkeypatch.setattr(jaccard, "CROWD", crowd)
    monkeypatch.setattr(jaccard, "BLOCK", block)
    words = BASE.split(" ")
    edits = [" ".join(rng.choice(WORDS) if rng.random() < p else w for w in words) for p in (0.01, 0.02, 0.03, 0.04, 0.05) for _ in range(5)]
    more = spark.createDataFrame([(10_000 + i, t, "en", 7, 1) for i, t in enumerate(edits)], COLS)
    texts = {3 * i: t for i, t in enumerate(TEXTS)} | {10_000 + i: t for i, t in enumerate(edits)}
    got = {k: (r["n_shingles"], r["component_id"]) for k, r in by_id(jaccard.join(docs.unionAll(more))).items()}
    assert got == plain_components(texts) and (crowd > 2 or jaccard.join(none).count() == 0)


def test_an_id_with_two_texts_links_through_both(spark):
    a, b = "one two three four five six seven eight", "red orange yellow green blue indigo violet black white"
    rows = spark.createDataFrame([(1, a), (1, b), (2, b), (3, "so far away from any other text"), (4, a), (None, a)], "doc_id long, text string")
    got = sorted(((r["doc_id"], r["component_id"]) for r in jaccard.join(rows).collect()), key=repr)
    assert got == sorted([(1, 1), (1, 1), (2, 1), (3, 3), (4, 1), (None, None)], key=repr)


def test_packed_keys_read_back():
    rng = np.random.default_rng(5)
    key = np.unique(rng.integers(0, 1 << 63, 5000).astype(np.uint64) << np.uint64(1))
    row = (7 << 33) + rng.integers(0, jaccard.BLOCK_ROWS, len(key))
    k, r = jaccard._unpack(jaccard._pack(key, row, 7 << 33))
    assert (k == key >> np.uint64(64 - jaccard.KEY_BITS)).all() and (r == row).all()


def test_sketch_distance_is_a_lower_bound():
    r = np.random.default_rng(1)
    for n in (1, 5, 60, 700):
        a = np.unique(r.integers(0, 1 << 63, n).astype(np.uint64))
        b = np.unique(np.concatenate([a[: n // 2], r.integers(0, 1 << 63, n).astype(np.uint64)]))
        assert jaccard.hamming(jaccard.sketch(a), jaccard.sketch(b)) <= len(np.setxor1d(a, b))


def test_search_finds_most_neighbours_and_leaves_out_unusable_vectors(spark):
    r = np.random.default_rng(3)
    x = r.normal(size=(1500, 64)).astype(np.float32)
    x[700:760] = x[0]
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(5000, None), (5050, [0.0] * 64), (5100, [float("nan")] * 64), (5150, [None] * 64)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = neighbours.search(df, df.where("vec_id % 50 = 0")).collect()
    unit = x.astype(float) / np.linalg.norm(x.astype(float), axis=1)[:, None]
    hit = 0
    for q in range(0, 1500, 50):
        s = unit @ unit[q]
        s[q] = -9
        want = sorted(range(1500), key=lambda i: (-round(s[i], 12), i))[:5]
        mine = sorted((g for g in got if g["query_id"] == q), key=lambda g: g["rank"])
        assert [g["rank"] for g in mine] == [1, 2, 3, 4, 5] and all(abs(g["score"] - s[g["vec_id"]]) < 1e-12 for g in mine)
        hit += len({g["vec_id"] for g in mine} & set(want))
    assert hit >= 0.9 * 150 and {g["query_id"] for g in got} == set(range(0, 1500, 50))
    assert [g["vec_id"] for g in sorted((g for g in got if g["query_id"] == 700), key=lambda g: g["rank"])] == [0, 701, 702, 703, 704]


def test_toxicity_holds_out(spark):
    data = "/root/testdata/sf0.1"  # smaller tables have some twenty toxic examples to learn from
    docs, labels = spark.read.parquet(f"{data}/documents.parquet"), spark.read.parquet(f"{data}/labels.parquet")
    model = toxicity.fit(docs, labels.where("doc_id % 2 = 0"))
    assert list(model.thresholds) == sorted(model.thresholds)
    rated = toxicity.score(docs.join(labels.where("doc_id % 2 = 1"), "doc_id"), model).collect()
    clean = [r["rejected"] for r in rated if r["toxic"] == 0]
    toxic = [r["rejected"] for r in rated if r["toxic"] == 1]
    assert sum(clean) <= 0.01 * len(clean) and sum(toxic) >= 0.9 * len(toxic)


def test_toxicity_without_labels_rejects_nothing(spark, docs):
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert toxicity.rated(docs, labels).where("rejected").count() == 0


def test_pipeline_stages_agree_with_their_operators(spark):
    import corpus_pipeline as p

    data = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{data}/documents.parquet")
    names = [n for n, _ in p.STAGES]
    assert names == ["toxicity", "near_duplicates", "suffix_dedup", "packing"] and p.run(spark, data).count() > 0
    kept = p.keep_one_of_each(spark, docs, data)
    heads = {r["component_id"] for r in jaccard.join(docs).collect()}
    assert {r["doc_id"] for r in kept.collect()} == heads and kept.columns == docs.columns
    cut = p.take_out_repeats(spark, docs, data)
    sizes = {r["doc_id"]: r["n_bytes"] - r["n_removed"] for r in suffixes.digests(docs).collect()}
    assert cut.columns == docs.columns and cut.count() == docs.count()
    assert all(0 <= sizes[r["doc_id"]] - len(r["text"].encode()) <= 24 for r in cut.collect())


def test_huffman_pieces_join_without_a_seam():
    """Codes counted up one by one, and bits packed over several pieces, whose seams fall inside words."""
    r = np.random.default_rng(3)
    lengths = huffman.code_lengths(r.zipf(1.2, 49408).clip(0, 10**8))
    codes, code, last = huffman.canonical_codes(lengths), 0, 0
    for s in sorted(np.flatnonzero(lengths), key=lambda s: (lengths[s], s)):
        code, last = code << int(lengths[s]) - last, int(lengths[s])
        assert int(codes[s]) == code
        code += 1
    ids = r.integers(0, 49408, 3 * 128 * huffman.BLOCK + 77).astype("<u2")
    bits, at = huffman.pack(ids, lengths, codes)
    assert len(at) == -(-len(ids) // huffman.BLOCK) and (np.diff(at) > 0).all()
    assert (huffman.unpack(bits, at, len(ids), huffman.decode_table(lengths, codes)) == ids).all()


def test_words_are_cut_and_known_in_arrays(library):
    """Cuts as the regular expression makes them, words around the key's length, and no word learned twice in half a million."""
    from nestpath.llm import words

    r = np.random.default_rng(5)
    parts = ["'s", "'ll", "'", "''", "'re", "'r", " ", "\n", "\x85", "7", "½", "é", "ß", "İ", "Ⱥ", "\0", "!", "<", "x", "abc", "abcdefghijklmn", "é" * 7, "'T", "\x1c"]
    texts = ["".join(r.choice(parts, r.integers(1, 30))) for _ in range(3000)] + ["", None, " ", *("y" * k + "\0" * j for k in range(1, 20) for j in range(3))]
    for t in texts:
        if t and "Ⱥ" not in t:
            raw = t.lower().encode() + b"\n" * 3
            assert [raw[i:j].decode() for i, j in zip(*words.cuts(np.frombuffer(raw, np.uint8)), strict=True)] == words.SPLIT.findall(t.lower())
    want = [ids_of(library, t) for t in texts]
    for kept in (words.WORDS_KEPT, 100):
        enc = WordEncoder(VOCAB, words_kept=kept)
        for _ in range(2):
            assert [np.frombuffer(x, "<u2").tolist() for x in enc.encode_many(texts)] == want
    enc, asked = WordEncoder(VOCAB), []
    enc._library_ids = lambda texts: [asked.extend(t.split(" ") for t in texts) or np.repeat(np.flatnonzero(enc.ends_word)[:1], t.count(" ") + 1).astype("<u2").tobytes() for t in texts]
    letters = np.frombuffer(b"abcdefghijklmnopqrstuvwxyz", "S1")
    many = ["".join(w) for w in letters[np.arange(500_000)[:, None] // 26 ** np.arange(4) % 26].astype(str)]
    many = [w + w[:1] * (i // 26**4) for i, w in enumerate(many)]
    for _ in range(2):
        assert sum(len(x) for x in enc.encode_many([" ".join(many[k : k + 1000]) for k in range(0, len(many), 1000)])) == 2 * len(many)
    assert sum(map(len, asked)) == len(set(many))
