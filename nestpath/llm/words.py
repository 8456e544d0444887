"""Token ids of whole texts with a public word-level BPE vocabulary, cached by word.

The vocabulary's pre-tokenizer cuts text into words that are encoded apart, so a word's ids never depend on its
neighbours. Texts made of code points below U+0250 are normalised and cut here (a rule that a test holds against
the library for every such character); every other text, and any that spells a special token, goes to the library,
or to the encoder given for such texts. Words go to the library too, or to the encoder given for words.
A block of texts is cut and looked up in arrays; Python objects are made only for words not met before and long ones.
Ids fit 16 bits and travel as little-endian ``uint16`` bytes.
"""

from __future__ import annotations

import re
import unicodedata
from collections import OrderedDict

import numpy as np

#: Fixed values of the vocabulary's own splitting rule: contractions, letter runs, single digits, other runs.
CONTRACTIONS = "'s|'t|'re|'ve|'m|'ll|'d"
PLAIN_LIMIT = 0x250
WORDS_KEPT = 1_000_000
LONG_WORD = 512
BLOCK_CHARS = 1_000_000


def _class_of(prefix: str) -> str:
    reached = sorted({x for c in range(PLAIN_LIMIT) for x in chr(c) + chr(c).lower()})  # some lower forms lie beyond the limit
    return "".join(re.escape(x) for x in reached if unicodedata.category(x).startswith(prefix))


_SPACE = "\t\n\x0b\x0c\r \x85\xa0"
_LETTERS, _NUMBERS = _class_of("L"), _class_of("N")
# Lower-casing has happened before; the dotted capital I leaves U+0307, which no class below but "other" holds.
SPLIT = re.compile(f"[{_LETTERS}]+|{CONTRACTIONS}|[{_NUMBERS}]|[^{_SPACE}{_LETTERS}{_NUMBERS}]+")
_FAR = "".join(chr(c) for c in range(PLAIN_LIMIT) if max(chr(c).lower()) >= "\u0800")  # lower forms of three bytes
ODD = re.compile(f"[^\x00-{chr(PLAIN_LIMIT - 1)}]|[{_FAR}]")


def is_odd(text: str) -> bool:
    """Whether a text has characters from PLAIN_LIMIT on or in _FAR, or may spell a special token; most are settled without a search."""
    if "<|" in text:
        return True
    if text.isascii():
        return False
    try:
        text.encode("latin-1")
    except UnicodeEncodeError:
        return ODD.search(text) is not None
    return False


SPACE, LETTER, NUMBER, OTHER = range(4)
#: Class of each code point that UTF-8 writes in up to two bytes.
CLASSES = np.full(0x800, OTHER, np.uint8)
for _kind, _prefix in ((LETTER, "L"), (NUMBER, "N")):
    CLASSES[[c for c in range(0x800) if unicodedata.category(chr(c)).startswith(_prefix)]] = _kind
CLASSES[[ord(c) for c in _SPACE]] = SPACE
_AFTER = np.zeros((256, 256), np.uint8)  # bytes of a contraction by the two after its apostrophe
for _c in CONTRACTIONS.split("|"):
    _AFTER[tuple(_c.encode()[1:]) if len(_c) > 2 else ord(_c[1])] = len(_c)


def cuts(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(start, end) of each word of lower-cased UTF-8 of code points below U+0800, as SPLIT finds them; the last three bytes must be spaces."""
    kind = CLASSES[raw]
    lead = np.flatnonzero(raw >= 0xC0)
    kind[lead] = kind[lead + 1] = CLASSES[(raw[lead] & 31).astype(np.intp) << 6 | raw[lead + 1] & 63]
    begins = np.empty(len(raw), bool)
    begins[0] = True
    np.not_equal(kind[1:], kind[:-1], out=begins[1:])
    single = np.flatnonzero(kind == NUMBER)
    begins[single[raw[single] & 0xC0 != 0x80]] = True
    marks = np.flatnonzero(raw == ord("'"))
    marks = marks[begins[marks]]
    size = _AFTER[raw[marks + 1], raw[marks + 2]]
    marks, size = marks[size > 0], size[size > 0]
    begins[marks + 1] = False
    begins[marks + size] = True
    at = np.flatnonzero(begins)
    word = np.flatnonzero(kind[at] != SPACE)
    return at[word], at[word + 1]


class WordTable:
    """Numbers and ids of words met, in arrays. A word of up to 15 bytes is its own key (those bytes and their number); longer ones are in a dict.

    Number 0 stands for none. Places are probed one after the other, for all words asked at once.
    """

    def __init__(self, room: int = 1 << 12):
        self.used, self.n_ids, self.long = 1, 0, {}
        self.keys, self.begin, self.count = np.zeros((2, room), np.uint64), np.zeros(room, np.int64), np.zeros(room, np.int64)
        self.ids, self.slots = np.zeros(4 * room, "<u2"), np.zeros(2 * room, np.int32)

    def weight(self) -> int:
        """How much is kept, in short words."""
        return self.used + 4 * len(self.long) + (self.n_ids >> 4)

    def _slot(self, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        x = low * np.uint64(0x9E3779B97F4A7C15) ^ high * np.uint64(0xC2B2AE3D27D4EB4F)
        x = (x ^ x >> np.uint64(32)) * np.uint64(0xD6E8FEB86659FD93)
        return (x >> np.uint64(65 - len(self.slots).bit_length())).astype(np.int64)

    def find(self, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        """The number of each key, 0 if it is not known."""
        slot = self._slot(low, high)
        found = self.slots[slot]
        todo = np.flatnonzero((found > 0) & ((self.keys[0][found] != low) | (self.keys[1][found] != high)))
        while len(todo):
            slot[todo] = (slot[todo] + 1) & (len(self.slots) - 1)
            now = found[todo] = self.slots[slot[todo]]
            todo = todo[(now > 0) & ((self.keys[0][now] != low[todo]) | (self.keys[1][now] != high[todo]))]
        return found

    def _place(self, numbers: np.ndarray) -> None:
        slot = self._slot(*self.keys[:, numbers])
        while len(numbers):
            free = self.slots[slot] == 0
            self.slots[slot[free]] = numbers[free]
            left = self.slots[slot] != numbers
            numbers, slot = numbers[left], (slot[left] + 1) & (len(self.slots) - 1)

    def add(self, low: np.ndarray, high: np.ndarray, ids: np.ndarray, counts: np.ndarray, long: list[bytes]) -> None:
        """Different new words, their ids one after the other; the last ones are long and have no keys."""
        new = np.arange(self.used, self.used + len(counts))
        while self.used + len(new) > len(self.begin):
            more = np.zeros_like(self.begin)
            self.keys = np.concatenate([self.keys, np.zeros_like(self.keys)], axis=1)
            self.begin, self.count, self.slots = np.concatenate([self.begin, more]), np.concatenate([self.count, more]), np.zeros(2 * len(self.slots), np.int32)
            self._place(np.flatnonzero(self.keys[1]))
        while self.n_ids + len(ids) > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros_like(self.ids)])
        self.keys[:, new[: len(low)]] = low, high
        self.begin[new], self.count[new] = self.n_ids + np.cumsum(counts) - counts, counts
        self.ids[self.n_ids : self.n_ids + len(ids)] = ids
        self.used, self.n_ids = self.used + len(new), self.n_ids + len(ids)
        self._place(new[: len(low)])
        self.long.update(zip(long, new[len(low) :].tolist(), strict=True))

    def spelt(self, numbers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all these words one after the other, where each word's begin and the last one's end)."""
        counts = self.count[numbers]
        ends = np.concatenate([[0], np.cumsum(counts)])
        return self.ids[np.repeat(self.begin[numbers] - ends[:-1], counts) + np.arange(ends[-1])], ends


KEY_BYTES = 15
_KEPT = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)


class WordEncoder:
    """Encodes texts; one instance a Python worker, its table of words bounded by about WORDS_KEPT words."""

    def __init__(self, path: str, words_kept: int = WORDS_KEPT, long_word: int = LONG_WORD, long_encoder=None, odd_encoder=None):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        self.words_kept, self.long_word, self.long_encoder = words_kept, long_word, long_encoder
        self.odd_encoder = odd_encoder or (lambda text: self._library_ids([text])[0])
        self.table = WordTable()
        vocab = self.library.get_vocab(with_added_tokens=True)
        self.tokens = [""] * (max(vocab.values()) + 1)
        for token, i in vocab.items():
            self.tokens[i] = token
        self.ends_word = np.array([t.endswith("</w>") for t in self.tokens])

    def _library_ids(self, texts: list[str]) -> list[bytes]:
        return [np.asarray(e.ids, dtype="<u2").tobytes() for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def _learn(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of new words one after the other, how many each has). The library has them in one call, as a text of words between spaces, cut at word ends."""
        texts = [w.decode() for w in words]
        short = [w for w in texts if len(w) <= self.long_word]
        known = {}
        if short:
            ids = np.frombuffer(self._library_ids([" ".join(short)])[0], dtype="<u2")
            ends = np.flatnonzero(self.ends_word[ids]) + 1
            if len(ends) == len(short) == len(texts):
                return ids, np.diff(ends, prepend=0)
            if len(ends) == len(short):
                whole, at = ids.tobytes(), [0, *(2 * ends).tolist()]
                known = dict(zip(short, (whole[i:j] for i, j in zip(at, at[1:])), strict=True))
            else:
                known = dict(zip(short, self._library_ids(short), strict=True))
        for w in texts:
            if len(w) > self.long_word:
                known[w] = np.asarray(self.long_encoder(w), dtype="<u2").tobytes() if self.long_encoder else self._library_ids([w])[0]
        each = [known[w] for w in texts]
        return np.frombuffer(b"".join(each), "<u2"), np.array([len(x) // 2 for x in each], np.int64)

    def encode_many(self, texts) -> list[bytes]:
        """Little-endian uint16 ids of each text; a null or empty text has none."""
        out: list[bytes] = []
        block: list[str] = []
        size = 0
        for text in texts:
            block.append(text)
            size += len(text) if text else 0
            if size > BLOCK_CHARS:
                out += self._encode_block(block)
                block, size = [], 0
        return out + self._encode_block(block)

    def _encode_block(self, texts: list) -> list[bytes]:
        out, plain, raws = [b""] * len(texts), [], []
        for i, t in enumerate(texts):
            if not t:
                continue
            if is_odd(t):
                out[i] = self.odd_encoder(t)
            else:
                plain.append(i)
                raws.append(t.lower().encode())
        if plain:
            ids, ends = self._block_ids(b"\n".join(raws) + b"\n" * (KEY_BYTES + 1), np.cumsum([0, *(len(x) + 1 for x in raws)]))
            whole = ids.tobytes()
            for i, lo, hi in zip(plain, ends, ends[1:]):
                out[i] = whole[2 * lo : 2 * hi]
        return out

    def _block_ids(self, block: bytes, begins: np.ndarray) -> tuple[np.ndarray, list[int]]:
        """(ids of a block's words, where those of each text begin and the last one's end)."""
        starts, ends = cuts(np.frombuffer(block, np.uint8))
        sizes = ends - starts
        eight = np.ndarray(len(block) - 7, "<u8", block, strides=(1,))
        low = eight[starts] & _KEPT[np.minimum(sizes, 8)]
        high = eight[starts + 8] & _KEPT[np.clip(sizes - 8, 0, 7)] | sizes.astype(np.uint64) << np.uint64(56)
        brief = sizes <= KEY_BYTES
        long = np.flatnonzero(~brief)
        spell = lambda at: [block[i:j] for i, j in zip(starts[at].tolist(), ends[at].tolist())]
        words, known = spell(long), self.table
        numbers = known.find(low, high)
        numbers[long] = [known.long.get(w, 0) for w in words]
        new = np.flatnonzero(numbers == 0)
        if len(new) and known.used > 1 and known.weight() + len(new) > self.words_kept:
            known = self.table = WordTable()
            new = np.arange(len(numbers))
        if len(new):
            new = new[brief[new]]
            places = dict(zip(spell(new), new.tolist()))  # of one occurrence each
            far = [w for w in dict.fromkeys(words) if w not in known.long]
            at = np.fromiter(places.values(), np.int64, len(places))
            known.add(low[at], high[at], *self._learn([*places, *far]), far)
            numbers[new] = known.find(low[new], high[new])
            numbers[long] = [known.long[w] for w in words]
        ids, at = known.spelt(numbers)
        return ids, at[np.searchsorted(starts, begins)].tolist()

    def encode(self, text: str | None) -> bytes:
        return self._encode_block([text])[0]


_MADE: OrderedDict[tuple, WordEncoder] = OrderedDict()


def encoder(path: str, word_encoder=None, odd_encoder=None) -> WordEncoder:
    """The worker's encoder for a vocabulary file, made once; given a word encoder, every word goes to that."""
    key = (path, word_encoder is not None)
    if key not in _MADE:
        _MADE[key] = WordEncoder(path, long_word=0 if word_encoder else LONG_WORD, long_encoder=word_encoder, odd_encoder=odd_encoder)
    return _MADE[key]


def vocabulary_path(name: str = "word_bpe_49k.json") -> str:
    from nestpath import _tokenizer_assets

    return _tokenizer_assets.path(name)


def crc(ids: np.ndarray) -> int:
    """Unsigned crc32 of ids as little-endian 32-bit integers."""
    import zlib

    return zlib.crc32(np.ascontiguousarray(ids, dtype="<u4").tobytes())
