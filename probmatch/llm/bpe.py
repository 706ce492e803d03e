"""Byte-level BPE encoding and decoding with content-defined chunk reuse.

A rolling hash over the bytes cuts each text where its content says so; the same passage therefore gives the same
chunks in whatever document it stands. A worker encodes a chunk once and keeps its ids in a bounded cache. Where two
chunks meet, a window around the join is encoded again and widened until its first tokens agree with those of the
left chunk and its last ones with those of the right chunk at a place where no merge can cross: before white space, or
where letters, digits and other marks meet. Text of one class without such a place (unspaced scripts, long numbers) is
one pre-token; there a sequence of tokens is the encoding of its bytes exactly if every two neighbours are the encoding
of theirs, so the window's first and last tokens are tried with the neighbours they would get. If nothing agrees the two
chunks become one. The ids are those of the tokenizers library for the whole text.

The vocabulary file is a parameter and is read on the workers. Chunks with unusual characters go to the tokenizers
library itself, all others to a faster implementation of the same merges.

Defined cases: a null text is the empty text (no tokens, decoded to the empty text); an empty table gives an empty
result; rows are handled one by one, so repeated rows and ids get equal results; very long texts are cut into chunks
of bounded size; `encode` passes all other columns through.
"""

from __future__ import annotations

import hashlib
import json
import re
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

MIN_CHUNK, MAX_CHUNK, CHUNK_BITS = 256, 8192, 10
ROLL = np.uint64(0x9E3779B97F4A7C15)
CACHE_BYTES = 48 << 20
#: What both implementations class alike, whatever version of the character tables they were built with.
PLAIN = re.compile("[\t\n\r -~¡-ɏ‐-‧]*")
#: No pre-token goes on beyond a printable ASCII character that white space follows.
SAFE_CUT = re.compile(rb"(?<=[!-~])(?=[ \n])")


_kinds: dict[str, str | None] = {"'": None}


def kind_of(c: str) -> str | None:
    """L(etter), N(umber) or O(ther) for characters whose class is the same in old and new character tables; None for white
    space, the apostrophe (which may begin a contraction) and all else."""
    kind = _kinds.get(c, "")
    if kind == "":
        old, new = unicodedata.ucd_3_2_0.category(c)[0], unicodedata.category(c)[0]
        kind = None if old != new or new in "ZC" else new if new in "LN" else "O"
        if len(_kinds) < 1 << 16:
            _kinds[c] = kind
    return kind


def class_cuts(data: bytes) -> list[int]:
    """Places inside the data where two classes meet; bytes of characters that the data cuts through are passed over."""
    at = 0
    while at < len(data) and data[at] & 0xC0 == 0x80:
        at += 1
    out, last = [], None
    for c in data[at:].decode("utf-8", "ignore"):
        kind = kind_of(c)
        if last is not None and kind is not None and kind != last:
            out.append(at)
        at, last = at + len(c.encode()), kind
    return out


def vocabulary_path(name: str = "byte_bpe_50k.json") -> str:
    from probmatch import _tokenizer_assets

    return _tokenizer_assets.path(name)


def cut_points(data: bytes) -> list[int]:
    """Ends of the content-defined chunks: where the hash of the last 16 bytes has CHUNK_BITS leading zeros, on a character boundary."""
    n = len(data)
    if n <= MIN_CHUNK:
        return [n] if n else []
    raw = np.frombuffer(data, np.uint8)
    h, p = raw.astype(np.uint64) + np.uint64(1), ROLL
    for width in (1, 2, 4, 8):
        nxt = h * p
        nxt[width:] += h[:-width]
        h, p = nxt, p * p
    at = np.flatnonzero((h[:-1] >> np.uint64(64 - CHUNK_BITS) == 0) & (raw[1:] & 0xC0 != 0x80)) + 1
    ends, last = [], 0
    for x in at.tolist():
        while x - last > MAX_CHUNK:
            last = _boundary(raw, last + MAX_CHUNK)
            ends.append(last)
        if x - last >= MIN_CHUNK:
            ends.append(x)
            last = x
    while n - last > MAX_CHUNK:
        last = _boundary(raw, last + MAX_CHUNK)
        ends.append(last)
    if last < n:
        ends.append(n)
    return ends


def _boundary(raw: np.ndarray, at: int) -> int:
    while raw[at] & 0xC0 == 0x80:
        at -= 1
    return at


class Codec:
    """A vocabulary, its encoders, and the cache of encoded chunks of one worker."""

    _loaded: dict[str, Codec] = {}

    @classmethod
    def of(cls, path: str | None) -> Codec:
        path = path or vocabulary_path()
        if path not in cls._loaded:
            cls._loaded[path] = cls(path)
        return cls._loaded[path]

    def __init__(self, path: str):
        import tiktoken
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.exact = Tokenizer.from_file(path)
        self.exact.no_truncation()
        self.exact.no_padding()
        back = _byte_of_char()
        vocab = spec["model"]["vocab"]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        size = max([*vocab.values(), *self.special.values()]) + 1
        self.bytes: list[bytes] = [b""] * size
        for token, k in vocab.items():
            self.bytes[k] = bytes(back[c] for c in token)
        for token, k in self.special.items():
            self.bytes[k] = token.encode()
        self.length = np.array([len(b) for b in self.bytes], np.int64)
        self.decimal = [str(k) for k in range(size)]
        ranks = {self.bytes[k]: k for k in vocab.values() if k not in self.special.values()}
        self.fast = None
        #: Pre-tokens follow the classes of characters, and merges are those of the list.
        self.classes = spec["pre_tokenizer"].get("type") == "ByteLevel" and spec["pre_tokenizer"].get("use_regex") and spec["normalizer"] is None and not spec["model"].get("ignore_merges")
        if self._ids_are_ranks(spec, vocab):
            self.fast = tiktoken.Encoding("chunks", pat_str=r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+", mergeable_ranks=ranks, special_tokens={})
        self.breaks = re.compile("|".join(map(re.escape, sorted(self.special, key=len, reverse=True)))) if self.special else None
        merges = [m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"]]
        self.merge = {(vocab[a], vocab[b]): (rank, vocab[a + b]) for rank, (a, b) in enumerate(merges)}
        self.single = {self.bytes[k]: k for k in vocab.values() if len(self.bytes[k]) == 1}
        self.pairs: dict[tuple[int, int], bool] = {}
        self.cache: dict[bytes, np.ndarray] = {}
        self.held = 0

    @staticmethod
    def _ids_are_ranks(spec: dict, vocab: dict[str, int]) -> bool:
        pre = spec["pre_tokenizer"]
        merges = [m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"]]
        return pre.get("type") == "ByteLevel" and pre.get("use_regex") and not pre.get("add_prefix_space") and spec["normalizer"] is None and all(vocab[a + b] == 256 + i for i, (a, b) in enumerate(merges))

    def plain_ids(self, data: bytes) -> np.ndarray:
        text = data.decode()
        if self.fast is not None and PLAIN.fullmatch(text):
            return np.array(self.fast.encode_ordinary(text), np.int32)
        return np.array(self.exact.encode(text, add_special_tokens=False).ids, np.int32)

    def chunk_ids(self, data: bytes) -> np.ndarray:
        ids = self.cache.get(data)
        if ids is None:
            ids = self.plain_ids(data)
            cost = len(data) + ids.nbytes + 200
            while self.cache and self.held + cost > CACHE_BYTES:
                old = next(iter(self.cache))
                self.held -= len(old) + self.cache.pop(old).nbytes + 200
            self.cache[data] = ids
            self.held += cost
        return ids

    def encode(self, text: str) -> np.ndarray:
        parts: list[np.ndarray] = []
        at = 0
        for m in self.breaks.finditer(text) if self.breaks and "<" in text else ():
            self._encode(text[at : m.start()].encode(), parts)
            parts.append(np.array([self.special[m.group()]], np.int32))
            at = m.end()
        self._encode(text[at:].encode(), parts)
        return np.concatenate(parts) if parts else np.empty(0, np.int32)

    def _encode(self, data: bytes, out: list[np.ndarray]) -> None:
        chunks, last = [], 0
        for end in cut_points(data):
            chunks.append(data[last:end])
            last = end
        if not chunks:
            return
        left = chunks[0]
        ids = self.chunk_ids(left)
        ends, done = np.cumsum(self.length[ids]), 0  # done: bytes of left whose ids are out already
        for right in chunks[1:]:
            own = self.chunk_ids(right)
            own_ends = np.cumsum(self.length[own])
            join = self._join(left, ids, ends, done, right, own, own_ends)
            if join is None:  # no agreement: the two become one
                left = left[done:] + right
                ids = self.plain_ids(left)
                ends, done = np.cumsum(self.length[ids]), 0
                continue
            x, middle, y = join
            out += [ids[_tokens(ends, done) : _tokens(ends, x)], middle]
            left, ids, ends, done = right, own, own_ends, y
        out.append(ids[_tokens(ends, done) :])

    def stay_apart(self, a: int, b: int) -> bool:
        """Whether the bytes of two tokens, as one pre-token, are encoded as these two."""
        known = self.pairs.get((a, b))
        if known is None:
            parts = [self.single[bytes([x])] for x in self.bytes[a] + self.bytes[b]]
            while True:
                best = min(((self.merge[p][0], i) for i, p in enumerate(zip(parts, parts[1:], strict=False)) if p in self.merge), default=None)
                if best is None:
                    break
                i = best[1]
                parts[i : i + 2] = [self.merge[parts[i], parts[i + 1]][1]]
            known = parts == [a, b]
            if len(self.pairs) >= 1 << 18:
                self.pairs.clear()
            self.pairs[a, b] = known
        return known

    def _join_run(self, left: bytes, ids: np.ndarray, ends: np.ndarray, done: int, right: bytes, own: np.ndarray, own_ends: np.ndarray):
        """(x, ids of left[x:] + right[:y], y) for a join inside a run of one class, which is part of one pre-token, or None."""
        reach = 96
        lo = max(done, len(left) - reach)
        while lo < len(left) and left[lo] & 0xC0 == 0x80:
            lo += 1
        tail, head = left[lo:].decode(), right[:reach].decode("utf-8", "ignore")
        kind = kind_of(tail[-1]) if tail and head else None
        if kind is None or kind_of(head[0]) != kind:
            return None
        a, b = len(left), 0  # the run within reach
        for c in reversed(tail):
            if kind_of(c) != kind:
                break
            a -= len(c.encode())
        for c in head:
            if kind_of(c) != kind:
                break
            b += len(c.encode())
        whole = lambda data, at: at in (0, len(data)) or data[at] & 0xC0 != 0x80
        # (cut, token before it) in the left, nearest first; (cut, token behind it) in the right
        first, last = _tokens(ends, a), _tokens(own_ends, b)
        lefts = [(int(ends[i]), int(ids[i])) for i in range(len(ids) - 1, first, -1) if ends[i - 1] >= a and whole(left, int(ends[i]))][:6]
        rights = [(int(own_ends[j - 1]) if j else 0, int(own[j])) for j in range(last) if whole(right, int(own_ends[j - 1]) if j else 0)][:6]
        for x, before in lefts:
            for y, after in rights:
                middle = self.plain_ids(left[x:] + right[:y]) if x < len(left) or y else np.empty(0, np.int32)
                line = [before, *middle.tolist(), after]
                if self.stay_apart(line[0], line[1]) and self.stay_apart(line[-2], line[-1]):
                    return x, middle, y
        return None

    def _join(self, left: bytes, ids: np.ndarray, ends: np.ndarray, done: int, right: bytes, own: np.ndarray, own_ends: np.ndarray):
        """(x, ids of left[x:] + right[:y], y), or None. The window reaches one cut beyond x and y; there it must repeat what the chunks have."""
        width = 64
        while True:
            lo = max(done, len(left) - width)
            before = [lo + m.start() for m in SAFE_CUT.finditer(left[lo:]) if m.start()]
            after = [m.start() for m in SAFE_CUT.finditer(right[:width])]
            if self.classes:
                if len(before) < 2:
                    before = sorted({*before, *(lo + x for x in class_cuts(left[lo:]))})
                if len(after) < 2:
                    after = sorted({*after, *class_cuts(right[:width])})
            if len(before) >= 2 and len(after) >= 2:
                (x1, x), (y, y1) = before[-2:], after[:2]
                window = self.plain_ids(left[x1:] + right[:y1])
                a, b = ids[_tokens(ends, x1) : _tokens(ends, x)], own[_tokens(own_ends, y) : _tokens(own_ends, y1)]
                if len(window) >= len(a) + len(b) and np.array_equal(window[: len(a)], a) and np.array_equal(window[len(window) - len(b) :], b) and self.length[a].sum() == x - x1 and self.length[b].sum() == y1 - y:
                    return x, window[len(a) : len(window) - len(b)], y
            if width == 64 and self.classes and (run := self._join_run(left, ids, ends, done, right, own, own_ends)) is not None:
                return run
            if lo == done and width >= len(right):
                return None
            width *= 4

    def decode(self, ids: list[int]) -> str:
        return b"".join([self.bytes[k] for k in ids]).decode("utf-8", "replace")


def _tokens(ends: np.ndarray, at: int) -> int:
    """Number of tokens that end at or before a byte position."""
    return int(np.searchsorted(ends, at, "right"))


def _byte_of_char() -> dict[str, int]:
    """Byte-level vocabularies write printable bytes as themselves and the others as the characters from U+0100 on."""
    printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in printable]
    return {chr(b): b for b in printable} | {chr(256 + i): b for i, b in enumerate(rest)}


def _texts(column: pa.ChunkedArray | pa.Array) -> Iterator[str]:
    for k in range(0, len(column), 64):
        for x in column.slice(k, 64):
            yield x.as_py() or ""


def encode(docs: DataFrame, *, text: str = "text", ids: str = "token_ids", path: str | None = None) -> DataFrame:
    """docs with a column of token ids (an equally named one is replaced)."""
    rest = [f for f in docs.schema.fields if f.name != ids]
    schema = T.StructType([*rest, T.StructField(ids, T.ArrayType(T.IntegerType()))])
    at = [f.name for f in docs.schema.fields].index(text)
    keep = [i for i, f in enumerate(docs.schema.fields) if f.name != ids]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = Codec.of(path)
        for whole in batches:
            for k in range(0, whole.num_rows, 256):
                batch = whole.slice(k, 256)
                values = [codec.encode(t) for t in _texts(batch.column(at))]
                offsets = np.concatenate([[0], np.cumsum([len(v) for v in values])]).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate([*values, np.empty(0, np.int32)])))
                yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in keep), lists], names=[f.name for f in schema.fields])

    return docs.mapInArrow(run, schema)


def decode(encoded: DataFrame, *, ids: str = "token_ids", text: str = "decoded_text", path: str | None = None) -> DataFrame:
    """encoded with the text of its token ids; null ids give a null text."""
    schema = T.StructType([*(f for f in encoded.schema.fields if f.name != text), T.StructField(text, T.StringType())])
    at = encoded.columns.index(ids)
    keep = [i for i, c in enumerate(encoded.columns) if c != text]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = Codec.of(path)
        for whole in batches:
            for k in range(0, whole.num_rows, 256):
                batch = whole.slice(k, 256)
                values = [None if x.as_py() is None else codec.decode(x.as_py()) for x in batch.column(at)]
                yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in keep), pa.array(values, pa.string())], names=[f.name for f in schema.fields])

    return encoded.mapInArrow(run, schema)


def round_trip(docs: DataFrame, *, key: str = "doc_id", text: str = "text", path: str | None = None) -> DataFrame:
    """Digests of the ids and of the text decoded from them, in one pass and without moving the ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = Codec.of(path)
        for batch in batches:
            n, of_ids, of_text = [], [], []
            for t in _texts(batch.column(1)):
                ids = codec.encode(t).tolist()
                n.append(len(ids))
                of_ids.append(hashlib.sha256(",".join([codec.decimal[k] for k in ids]).encode()).hexdigest())
                of_text.append(hashlib.sha256(codec.decode(ids).encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(of_ids, pa.string()), pa.array(of_text, pa.string())], names=["k", "n_tokens", "ids_sha256", "decoded_sha256"])

    kind = docs.schema[key].dataType.simpleString()
    out = docs.selectExpr(f"`{key}` AS k", f"`{text}` AS t").mapInArrow(run, f"k {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")
    return out.withColumnRenamed("k", key)
