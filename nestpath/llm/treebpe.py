"""Tree concatenation: BPE of unsplit text by halves, joined through growing windows.

Every word of the pre-tokenizer, short or long, is cut into leaves of a few symbols; leaves are encoded apart, and each
join re-encodes a window of tokens around the seam, doubled until the first and the last token of the new encoding
are those that stood there before. Tokens next to each other in an encoding stay compatible wherever they appear,
so agreement on both sides makes the whole exact; a window that covers both halves is exact by itself.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestpath.plans.scratch import ship_package

from .words import encoder

LEAF = 4
SEAM = 1
SHORT, SHORT_KEPT = 8, 100_000


def byte_symbols() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies: printable Latin-1 keeps itself."""
    keep = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    rest = iter(range(0x100, 0x200))
    return [chr(b) if b in keep else chr(next(rest)) for b in range(256)]


class TreeEncoder:
    """Encodes one pre-token at a time from a vocabulary file's merges."""

    def __init__(self, path: str, leaf: int = LEAF):
        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        self.vocab, self.leaf, self.suffix = model["vocab"], leaf, model["end_of_word_suffix"]
        self.ranks: dict[tuple[int, int], tuple[int, int]] = {}
        self.parts: dict[int, tuple[int, int]] = {}
        for rank, merge in enumerate(model["merges"]):
            a, b = merge.split(" ") if isinstance(merge, str) else merge
            made = self.vocab[a + b]
            self.ranks[self.vocab[a], self.vocab[b]] = rank, made
            self.parts[made] = self.vocab[a], self.vocab[b]
        self.symbols = byte_symbols()
        self.inner, self.last = ([self.vocab[c + end] for c in self.symbols] for end in ("", self.suffix))
        self.short = lru_cache(SHORT_KEPT)(self.again)

    def start(self, word: str) -> tuple[int, ...]:
        """Symbols of a word, the last with the word-end mark."""
        raw = word.encode()
        return (*map(self.inner.__getitem__, raw[:-1]), self.last[raw[-1]])

    def spell(self, token: int) -> list[int]:
        """The symbols that a token was merged from."""
        out, todo = [], [token]
        while todo:
            t = todo.pop()
            if t in self.parts:
                a, b = self.parts[t]
                todo += [b, a]
            else:
                out.append(t)
        return out

    def direct(self, symbols: list[int]) -> list[int]:
        """Merge by rank, leftmost first among equals."""
        ids, n = list(symbols), len(symbols)
        left, right = list(range(-1, n - 1)), list(range(1, n + 1))
        heap = [(self.ranks[p][0], i, p) for i in range(n - 1) if (p := (ids[i], ids[i + 1])) in self.ranks]
        heapq.heapify(heap)
        while heap:
            _, i, pair = heapq.heappop(heap)
            j = right[i] if ids[i] is not None else n
            if j >= n or (ids[i], ids[j]) != pair:
                continue
            ids[i], ids[j] = self.ranks[pair][1], None
            right[i] = k = right[j]
            if k < n:
                left[k] = i
                if (p := (ids[i], ids[k])) in self.ranks:
                    heapq.heappush(heap, (self.ranks[p][0], i, p))
            h = left[i]
            if h >= 0 and (p := (ids[h], ids[i])) in self.ranks:
                heapq.heappush(heap, (self.ranks[p][0], h, p))
        return [t for t in ids if t is not None]

    def again(self, tokens: tuple[int, ...]) -> tuple[int, ...]:
        """The encoding of what tokens or symbols spell."""
        return tuple(self.direct([s for t in tokens for s in self.spell(t)]))

    def join(self, a: tuple[int, ...], b: tuple[int, ...]) -> tuple[int, ...]:
        width = SEAM
        while True:
            p, q = min(width, len(a)), min(width, len(b))
            old = a[len(a) - p :] + b[:q]
            new = self.short(old) if len(old) <= SHORT else self.again(old)
            if (p == len(a) or new[0] == old[0]) and (q == len(b) or new[-1] == old[-1]):
                return a[: len(a) - p] + new + b[q:]
            width *= 2

    def encode(self, word: str) -> list[int]:
        """Ids of a word: leaves first, then joins level by level, so that no stack grows with the text."""
        symbols = self.start(word)
        leaf = self.short if self.leaf <= SHORT else self.again
        runs = [leaf(symbols[i : i + self.leaf]) for i in range(0, len(symbols), self.leaf)]
        while len(runs) > 1:
            runs = [self.join(*runs[i : i + 2]) if i + 1 < len(runs) else runs[i] for i in range(0, len(runs), 2)]
        return list(runs[0])


SPECIAL = re.compile(r"(<\|startoftext\|>|<\|endoftext\|>)")
_TREES: dict[str, TreeEncoder] = {}


def tree(path: str) -> TreeEncoder:
    if path not in _TREES:
        _TREES[path] = TreeEncoder(path)
    return _TREES[path]


class DocumentEncoder:
    """Whole texts: words from the worker's cache, new ones by the tree; the library's own merges are not used."""

    def __init__(self, path: str):
        self.tree = tree(path)
        self.back = {s: b for b, s in enumerate(self.tree.symbols)}
        self.words = encoder(path, self.tree.encode, self._odd)

    def encode_many(self, texts: list) -> list[np.ndarray]:
        return [np.frombuffer(x, "<u2") for x in self.words.encode_many(texts)]

    def _odd(self, text: str) -> bytes:
        """Texts with unusual characters or special tokens: the library's own normal form and cuts, the tree's merges."""
        lib, ids = self.words.library, []
        for run in SPECIAL.split(text):
            if SPECIAL.fullmatch(run):
                ids.append(lib.token_to_id(run))
            elif run:
                for piece, _ in lib.pre_tokenizer.pre_tokenize_str(lib.normalizer.normalize_str(run)):
                    ids += self.tree.encode(bytes(self.back[c] for c in piece).decode("utf-8"))
        return np.array(ids, dtype="<u2").tobytes()

    def decode(self, ids: np.ndarray) -> str:
        """As the library without a decoder: tokens with a space between."""
        return " ".join(map(self.words.tokens.__getitem__, ids.tolist()))


def encode_digests(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of every whole text. Null or empty text: no ids."""
    ship_package(docs.sparkSession)

    def run(batches):
        enc = DocumentEncoder(vocabulary)
        decimal = [str(i) for i in range(len(enc.words.tokens))]
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                all_ids = enc.encode_many(batch.column(1)[lo : lo + 256].to_pylist())
                sha = [hashlib.sha256(" ".join(map(decimal.__getitem__, x.tolist())).encode()).hexdigest() for x in all_ids]
                text = [hashlib.sha256(enc.decode(x).encode("utf-8")).hexdigest() for x in all_ids]
                yield pa.RecordBatch.from_arrays([batch.column(0)[lo : lo + 256], pa.array([len(x) for x in all_ids], pa.int64()), pa.array(sha), pa.array(text)], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode_ids(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, ids array<int>) of every whole text."""
    ship_package(docs.sparkSession)

    def run(batches):
        enc = DocumentEncoder(vocabulary)
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                ids = enc.encode_many(batch.column(1)[lo : lo + 256].to_pylist())
                yield pa.RecordBatch.from_arrays([batch.column(0)[lo : lo + 256], pa.array([x.tolist() for x in ids], pa.list_(pa.int32()))], names=["doc_id", "ids"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "doc_id long, ids array<int>")


def decode_ids(ids: DataFrame, vocabulary: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """(doc_id, text) of id lists; null ids decode to an empty text."""
    ship_package(ids.sparkSession)

    def run(batches):
        tokens = encoder(vocabulary).tokens
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([" ".join(tokens[i] for i in x or []) for x in batch.column(1).to_pylist()], pa.string())], names=["doc_id", "text"])

    return ids.select(F.col(id_col).cast("long").alias("doc_id"), F.col(ids_col).alias("ids")).mapInArrow(run, "doc_id long, text string")
