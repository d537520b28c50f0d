"""BPE encoding and decoding with a segment tree over adjacent pair ranks.

A word's symbols are the leaves' left ends: leaf i holds the merge rank of symbol i with the next living symbol, and
every inner node of the binary tree the least (rank, position) below it. Every word goes through it, short or long. The root is thus the leftmost lowest-rank merge; applying it
changes at most three leaves, each updated along one path. A word of n symbols costs O(n log n), however long it is.

Behaviour of :func:`encode_documents`: null text counts as empty and gives no ids and the digest of nothing; repeated
rows are encoded each; an empty table gives an empty table; other columns of the input are ignored; texts are encoded
whole, and the memo of word encodings is bounded, so memory follows the longest text only.
"""

from __future__ import annotations

import hashlib
import json
import re
import struct
import unicodedata
from collections.abc import Iterable, Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from .common import read, text_columns

# Fixed values of the vocabulary's file format.
END = "</w>"
WORDS = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: White space as the tokenizers library's patterns have it (without the separators 1C-1F, which Python adds).
SPACE = "\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"

#: Word encodings that a worker remembers at most; the memo is emptied when it is full.
MEMO = 300_000
_FAR = 1 << 62


def byte_letters() -> dict[int, str]:
    """The printable stand-in of each byte in byte-level vocabularies: itself if printable, else the next code from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(rest)}


class PairTree:
    """Least key over the leaves of a binary tree in one array (the children of node i are 2i and 2i + 1), with point updates."""

    def __init__(self, keys: list[int]):
        self.leaves = n = 1 << max(0, len(keys) - 1).bit_length()
        self.nodes = nodes = [_FAR] * n + keys + [_FAR] * (n - len(keys))
        for i in range(n - 1, 0, -1):
            a, b = nodes[2 * i], nodes[2 * i + 1]
            nodes[i] = a if a < b else b

    def root(self) -> int:
        return self.nodes[1]

    def put(self, i: int, key: int) -> None:
        nodes = self.nodes
        i += self.leaves
        nodes[i] = key
        while i > 1:
            other = nodes[i ^ 1]
            i >>= 1
            key = key if key < other else other
            if nodes[i] == key:
                return
            nodes[i] = key


class _Memo(dict):
    """Remembers the encodings of words of ordinary length."""

    def __init__(self, make):
        super().__init__()
        self.make = make

    def __missing__(self, word: str) -> bytes:
        packed = self.make(word)
        if len(word) <= 64:
            self[word] = packed
        return packed


class Bpe:
    """Encoder and decoder of a word-level byte BPE whose words end in a suffix."""

    def __init__(self, spec: dict):
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.added = {x["content"]: x["id"] for x in spec["added_tokens"]}
        pairs = [m if isinstance(m, (list, tuple)) else m.split(" ") for m in model["merges"]]
        #: pair of ids -> rank * 2^32 + id of the merged symbol
        self.merges = {(self.vocab[a], self.vocab[b]): (rank << 32) | self.vocab[a + b] for rank, (a, b) in enumerate(pairs)}
        letters = byte_letters()
        self.inner = [self.vocab[letters[b]] for b in range(256)]
        self.last = [self.vocab[letters[b] + END] for b in range(256)]
        self.piece = [""] * (max([*self.vocab.values(), *self.added.values()]) + 1)
        for token, i in [*self.vocab.items(), *self.added.items()]:
            self.piece[i] = token
        self.special = re.compile("(" + "|".join(map(re.escape, sorted(self.added, key=len, reverse=True))) + ")") if self.added else None
        self.words = regex.compile(WORDS.replace(r"\s", SPACE))
        # The same words for texts without marks, numbers other than digits, and characters past Latin; it is faster.
        self.latin_words = re.compile(rf"[^\W\d_]+|'(?:[stmd]|re|ve|ll)|\d|(?:[^\w{SPACE}]|_)+")
        self.beyond_latin = re.compile("[^\x00-\u024f]|[\xb2\xb3\xb9\xbc-\xbe]")
        self.memo = _Memo(self.word)

    def merge(self, ids: list[int]) -> list[int]:
        """Apply merges to one word's symbols, lowest rank first and leftmost among equals."""
        n, get = len(ids), self.merges.get
        # a leaf's key: rank, then position
        keys = [(m >> 32 << 32) | i if (m := get(pair)) is not None else _FAR for i, pair in enumerate(zip(ids, ids[1:]))]
        if not keys or min(keys) == _FAR:
            return ids
        tree = PairTree(keys)
        put, nodes = tree.put, tree.nodes
        after, before = [*range(1, n), -1], [-1, *range(n - 1)]
        while (top := nodes[1]) != _FAR:
            i = top & 0xFFFFFFFF
            j = after[i]
            new = ids[i] = get((ids[i], ids[j])) & 0xFFFFFFFF
            ids[j] = -1
            k = after[i] = after[j]
            if k >= 0:
                before[k] = i
                put(i, (m >> 32 << 32) | i if (m := get((new, ids[k]))) is not None else _FAR)
                put(j, _FAR)
            else:
                put(i, _FAR)
            if (p := before[i]) >= 0:
                put(p, (m >> 32 << 32) | p if (m := get((ids[p], new))) is not None else _FAR)
        return [x for x in ids if x >= 0]

    def word(self, word: str) -> bytes:
        """Ids of one word as little-endian unsigned 32-bit integers."""
        raw = word.encode("utf-8", "replace")
        ids = [*map(self.inner.__getitem__, raw)]
        ids[-1] = self.last[raw[-1]]
        ids = self.merge(ids)
        return struct.pack(f"<{len(ids)}I", *ids)

    def _plain(self, text: str, out: list[bytes]) -> None:
        if not text.isascii():
            text = unicodedata.normalize("NFC", text).replace("\u03a3", "\u03c3")
        text = text.lower()
        find = self.words if self.beyond_latin.search(text) else self.latin_words
        if len(self.memo) > MEMO:
            self.memo.clear()
        out.extend(map(self.memo.__getitem__, find.findall(text)))

    def encode_packed(self, text: str | None) -> bytes:
        out: list[bytes] = []
        if text:
            if self.special is None or "<|" not in text and not self.special.search(text):
                self._plain(text, out)
            else:
                for i, part in enumerate(self.special.split(text)):
                    if i % 2:
                        out.append(self.added[part].to_bytes(4, "little"))
                    elif part:
                        self._plain(part, out)
        return b"".join(out)

    def encode(self, text: str | None) -> list[int]:
        return np.frombuffer(self.encode_packed(text), dtype="<u4").tolist()

    def decode(self, ids: Iterable[int]) -> str:
        """Tokens joined by spaces, special tokens included: this vocabulary's file names no decoder."""
        return " ".join(map(self.piece.__getitem__, ids))


def vocabulary_path() -> str:
    from cohortfrag import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def load_spec(path: str | None = None) -> dict:
    """The vocabulary file, read on the driver; executors get it as a broadcast of fixed size."""
    return json.loads(Path(path or vocabulary_path()).read_text(encoding="utf-8"))


#: The encoder that a worker has built, by broadcast: reused by the tasks that follow.
_ENCODERS: dict[int, Bpe] = {}

SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
FULL_SCHEMA = "doc_id long, ids array<int>, decoded string"


def encode_documents(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", path: str | None = None, digests: bool = False) -> DataFrame:
    """Encode every whole text and decode it again: (doc_id, ids, decoded), or the digests of the two."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(json.dumps(load_spec(path)))
    tag = shared._jbroadcast.id() if hasattr(shared, "_jbroadcast") else id(shared)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = _ENCODERS.get(tag)
        if bpe is None:
            _ENCODERS.clear()
            bpe = _ENCODERS[tag] = Bpe(json.loads(shared.value))
        for batch in batches:
            counts, first, second = [], [], []
            for cell in batch.column(1):
                packed = bpe.encode_packed(cell.as_py())
                ids = np.frombuffer(packed, dtype="<u4")
                decoded = bpe.decode(ids.tolist())
                if digests:
                    counts.append(len(ids))
                    first.append(hashlib.sha256(packed).hexdigest())
                    second.append(hashlib.sha256(decoded.encode("utf-8")).hexdigest())
                else:
                    first.append(ids.astype(np.int32))
                    second.append(decoded)
            if digests:
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(counts, pa.int64()), pa.array(first, pa.string()), pa.array(second, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])
            else:
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(first, pa.list_(pa.int32())), pa.array(second, pa.string())], ["doc_id", "ids", "decoded"])

    return text_columns(docs, id_col, text_col).mapInArrow(run, SCHEMA if digests else FULL_SCHEMA)


def op4_bpe_segment_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_documents(read(spark, sf_dir, "documents"), digests=True)
