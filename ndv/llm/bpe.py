"""Exact byte-pair encoding by backtracking over longest matches, and decoding by an offset table.

A merge-by-merge encoder repeats passes over a word. Here an Aho-Corasick automaton lists all vocabulary matches of
a word in one pass; the encoder takes the longest match, checks it against its left neighbour with the
pair-compatibility table, and falls back to the next shorter match, or one token back, where the pair is not one
that merging would leave side by side. Places that failed once are remembered, so no place is tried twice.

Two neighbours are compatible when undoing merges from both sides of their border never meets a pair that would
have merged earlier across the border.

Decoding gathers the bytes of all tokens of a text from one buffer by their offsets.

Defined results: a null or empty text has no ids and decodes to the empty text; strings of special tokens inside a
text become those tokens, as the tokenizer file says; rows are independent of each other, so ties and repeated rows
need no rule; an empty table gives an empty result; other columns are left behind.
"""

from __future__ import annotations

import json
import re
from collections.abc import Iterator
from struct import pack

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ndv.llm.common import texts

#: Words whose ids a worker keeps, in each of two halves.
MEMO_WORDS = 100_000
#: Bytes of text after which a worker hands on what it has.
OUT_BYTES = 4_000_000
WORD_END = "</w>"
#: Added to the code of a symbol that ends a word, so that a word is a plain string of symbols.
ENDING = 0xE000
BEYOND_LATIN = re.compile("[^\x00-\u024f]").search


class Vocabulary:
    """Ids, merges and matches of a word-end tokenizer file with byte symbols."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        if model["type"] != "BPE" or model.get("end_of_word_suffix") != WORD_END:
            raise ValueError("a BPE file with word ends is needed")
        self.normalize = normalizer(spec["normalizer"])
        kinds = [n["type"] for n in spec["normalizer"].get("normalizers", [])]
        # composed Latin letters are in normal form, and white space only parts words: lower case is all there is to do
        self.latin_lower = kinds == ["NFC", "Replace", "Lowercase"]
        pattern = spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]
        self.words = regex.compile(pattern).findall
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        #: how they begin: a text without any of these holds none
        self.marks = sorted({name[:2] for name in self.special})
        self.split_special = regex.compile("|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) or r"(?!)")
        self.symbols = [byte_symbol(b) for b in range(256)]

        ids: dict[str, int] = model["vocab"]
        merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        size = max([*ids.values(), *self.special.values()]) + 1
        self.size = size
        self.left, self.right = list(range(size)), list(range(size))
        self.pairs: dict[int, int] = {}  # first * size + second -> what they merge into
        for a, b in merges:
            whole = ids[a + b]
            self.left[whole], self.right[whole] = ids[a], ids[b]
            self.pairs[ids[a] * size + ids[b]] = whole
        self.lengths = [0] * size
        self.matches = ahocorasick.Automaton()
        names = [""] * size
        for name, i in ids.items():
            names[i] = name
            if name not in self.special:
                unit = as_symbols(name)
                self.lengths[i] = len(unit)
                self.matches.add_word(unit, i)
        self.matches.make_automaton()
        # for each token the next shorter one that begins it
        self.shorter = [-1] * size
        unit_ids = {as_symbols(n): i for n, i in ids.items() if n not in self.special}
        for unit, i in unit_ids.items():
            for k in range(len(unit) - 1, 0, -1):
                if unit[:k] in unit_ids:
                    self.shorter[i] = unit_ids[unit[:k]]
                    break
        for name, i in self.special.items():
            names[i] = name
        # each token's bytes, followed by the space that stands between tokens of a decoded text
        spelled = [(n + " ").encode() for n in names]
        self.offsets = np.cumsum([0, *map(len, spelled)], dtype=np.int64)
        self.buffer = np.frombuffer(b"".join(spelled), np.uint8)
        self.compatible: dict[int, bool] = {}
        self.memo = Memo(self)

    def fits(self, first: int, second: int) -> bool:
        """Whether merging leaves the two tokens side by side. Ids rise in the order of the merges."""
        key = first * self.size + second
        known = self.compatible.get(key)
        if known is None:
            if len(self.compatible) > MEMO_WORDS:
                self.compatible.clear()
            known = self.compatible[key] = self._fits(first, second)
        return known

    def _fits(self, first: int, second: int) -> bool:
        left, right, pairs, size = self.left, self.right, self.pairs, self.size
        bound = size
        while True:
            if pairs.get(first * size + second, bound) < bound:
                return False
            # undo the younger of the two merges next to the border; a symbol cannot be undone
            if first > second:
                bound, undone = first, right[first]
                if undone != first:
                    first = undone
                    continue
                bound, undone = second + 1, left[second]
                if undone == second:
                    return True
                second = undone
            else:
                bound, undone = second + 1, left[second]
                if undone != second:
                    second = undone
                    continue
                bound, undone = first, right[first]
                if undone == first:
                    return True
                first = undone

    def word_ids(self, word: str) -> list[int]:
        unit = word if word.isascii() and word.isprintable() else "".join([self.symbols[b] for b in word.encode("utf-8", "surrogatepass")])
        unit = unit[:-1] + chr(ENDING + ord(unit[-1]))
        lengths, shorter, known, wide, size = self.lengths, self.shorter, self.compatible.get, self.size, len(unit)
        longest = [0] * size
        for end, token in self.matches.iter(unit):
            longest[end + 1 - lengths[token]] = token  # later matches of a start are longer
        open_ = [True] * (size + 1)
        taken: list[int] = []
        at, last, token = 0, -1, longest[0]
        while True:
            end = at + lengths[token]
            fits = open_[end]
            if fits and last >= 0:
                fits = known(last * wide + token)
                if fits is None:
                    fits = self.fits(last, token)
            if fits:
                taken.append(token)
                if end == size:
                    return taken
                at, last, token = end, token, longest[end]
                continue
            token = shorter[token]
            while token < 0:  # nothing fits here: take back the token before
                open_[at] = False
                token = taken.pop()
                at -= lengths[token]
                last = taken[-1] if taken else -1
                token = shorter[token]

    def encode(self, text: str | None) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        if not text:
            return b""
        look = self.memo
        if not any(mark in text for mark in self.marks):
            plain = text.lower() if self.latin_lower and BEYOND_LATIN(text) is None else self.normalize(text)
            return b"".join(map(look.__getitem__, self.words(plain)))
        out, at = [], 0
        for m in self.split_special.finditer(text):
            out += map(look.__getitem__, self.words(self.normalize(text[at : m.start()])))
            out.append(self.special[m[0]].to_bytes(4, "little"))
            at = m.end()
        out += map(look.__getitem__, self.words(self.normalize(text[at:])))
        return b"".join(out)

    def decode(self, ids: bytes) -> bytes:
        """The tokens' spellings with a space between, in UTF-8."""
        if not ids:
            return b""
        tokens = np.frombuffer(ids, "<u4")
        out = []
        for k in range(0, len(tokens), 1 << 18):
            part = tokens[k : k + (1 << 18)]
            begin = self.offsets[part]
            length = self.offsets[part + 1] - begin
            ends = np.cumsum(length)
            out.append(self.buffer[np.repeat(begin - ends + length, length) + np.arange(ends[-1])].tobytes())
        return b"".join(out)[:-1]


class Memo(dict):
    """Word -> bytes of its ids. When it is full it becomes the older half, of which words that come again move over."""

    def __init__(self, vocabulary: Vocabulary):
        super().__init__()
        self.vocabulary = vocabulary
        self.older: dict[str, bytes] = {}

    def __missing__(self, word: str) -> bytes:
        ids = self.older.get(word)
        if ids is None:
            found = self.vocabulary.word_ids(word)
            ids = pack(f"<{len(found)}I", *found)
        if len(self) >= MEMO_WORDS:
            self.older = dict(self)
            self.clear()
        self[word] = ids
        return ids


def normalizer(spec: dict):
    """The text normalizer of a tokenizer file as a function."""
    from tokenizers import Regex, normalizers

    def part(s: dict):
        if s["type"] == "Sequence":
            return normalizers.Sequence([part(x) for x in s["normalizers"]])
        if s["type"] == "Replace":
            (kind, pattern), = s["pattern"].items()
            return normalizers.Replace(Regex(pattern) if kind == "Regex" else pattern, s["content"])
        return getattr(normalizers, s["type"])()

    return part(spec).normalize_str


def byte_symbol(byte: int) -> str:
    """The printable symbol that stands for a byte: itself if it is printable, else a letter from 256 on, in order."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    if byte in plain:
        return chr(byte)
    return chr(256 + sum(1 for b in range(byte) if b not in plain))


def as_symbols(name: str) -> str:
    """A token's name as symbols, the last one marked if it ends a word."""
    if name.endswith(WORD_END) and len(name) > len(WORD_END):
        name = name[: -len(WORD_END)]
        return name[:-1] + chr(ENDING + ord(name[-1]))
    return name


_loaded: dict[str, Vocabulary] = {}


def vocabulary(path: str) -> Vocabulary:
    """One vocabulary per worker process and file."""
    if path not in _loaded:
        _loaded[path] = Vocabulary(path)
    return _loaded[path]


def encode(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", decoded: bool = False) -> DataFrame:
    """``id_col, ids`` (binary) and, if asked for, ``decoded``: the ids decoded again."""
    kind = docs.schema[id_col].dataType.simpleString()
    schema = f"id {kind}, ids binary" + ", decoded string" * decoded

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = vocabulary(path)
        for batch in batches:
            begin, held, ids, back = 0, 0, [], []
            for i in range(batch.num_rows):
                ids.append(v.encode(batch.column(1)[i].as_py()))
                if decoded:
                    back.append(v.decode(ids[-1]))
                held += len(ids[-1]) + len(back[-1] if decoded else b"")
                if held > OUT_BYTES or i + 1 == batch.num_rows:
                    cols = [batch.column(0).slice(begin, i + 1 - begin), pa.array(ids, pa.binary())]
                    if decoded:
                        cols.append(pa.array(back, pa.binary()).cast(pa.string()))
                    yield pa.RecordBatch.from_arrays(cols, names=["id", "ids", "decoded"][: len(cols)])
                    begin, held, ids, back = i + 1, 0, [], []

    out = texts(docs, id_col, text_col).mapInArrow(run, schema)
    return out.withColumnRenamed("id", id_col)


def decode(rows: DataFrame, path: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """``id_col, text`` for rows with binary ids; null ids decode to the empty text."""
    kind = rows.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = vocabulary(path)
        for batch in batches:
            back = [v.decode(x.as_py() or b"") for x in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(back, pa.binary()).cast(pa.string())], names=["id", "text"])

    return rows.select(F.col(id_col).alias("id"), ids_col).mapInArrow(run, f"id {kind}, text string").withColumnRenamed("id", id_col)
