"""Benchmark decontamination with the q-gram lemma on overlapping diagonal bands.

Texts are compared in a folded form: lower case, runs of ASCII characters other than letters and digits as one blank, and a
blank at either end. Each benchmark item is cut into overlapping segments of at most ``SEGMENT`` bytes; equal segments
of different items are one. A stretch of a document within k = m // ``EDIT_SHARE`` edits of a segment of m bytes keeps at least
m - q + 1 - k q of its q-grams, and their diagonals (document position less segment position) differ by at most k. Four
steps use this, each exact for the budget k:

1. of k + 1 disjoint pieces of the segment one is in the stretch as it is: pieces of the document that are in no segment are
   dropped by one table lookup each, the others name a segment and a diagonal;
2. bands of diagonals are 2(k+1) wide and begin every k+1, so every k+1 neighbouring diagonals lie in one band whole; a
   named diagonal stands for the two bands that hold it. Bands with equal document windows are one from here on, so a
   text that repeats itself costs what its distinct windows cost;
3. the q-grams that segment and document share in a band are counted, each place of the segment once; bands that reach the
   bound are kept;
4. the band's stretch is verified by banded alignment against the segment, free at both ends of the document.

A document is contaminated if any segment is found. Found stretches of an item that overlap are one region. Pieces are looked
up in slices of at most ``SLICE`` pairs of a position and a segment, so memory is bounded for any text and any benchmark.

Items whose folded text is shorter than ``LEAST`` bytes are matched whole, between word ends, with one edit from ``ONE_EDIT``
bytes on and none below; items shorter than a q-gram only match a document that is nothing else. Null items and items without a
letter or digit match nothing. Benchmark items are worked on in blocks of at most ``BLOCK_BYTES``, so the index that is broadcast
has a fixed bound; larger benchmarks take more passes. Repeated items are found each.

Defined results: a null text is an empty one and is clean; repeated rows are searched each; an empty benchmark leaves all
clean; an empty table gives an empty table. Texts are searched whole, in pieces that overlap by more than a segment.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bounded_batches, read, text_columns

Q = 8
SEGMENT = 80
#: edits allowed: one in so many bytes
EDIT_SHARE = 12
#: items of fewer folded bytes are matched whole, from ``ONE_EDIT`` bytes on with one edit
LEAST = 40
ONE_EDIT = 20
#: longest piece that is looked up
PIECE_BYTES = 11
#: folded benchmark bytes in one index
BLOCK_BYTES = 4_000_000
#: document bytes that are searched at a time
PIECE = 200_000
#: pairs of a document position and a segment, and candidate bands, that are worked on at a time
SLICE = 1 << 19
BANDS = 1 << 13
#: bytes between documents that are searched together: more than the edits of two segments, so no two stretches meet there
GAP = 2 * (SEGMENT // EDIT_SHARE) + 2
#: a multiple of the steps between bands, whatever the edits
ALIGN = math.lcm(*range(1, SEGMENT // EDIT_SHARE + 2))

_FOLD = bytes(c if c >= 128 or chr(c).isalnum() else 32 for c in range(256))


def fold(text: str | None) -> bytes:
    return b" ".join((text or "").lower().encode("utf-8", "replace").translate(_FOLD).split())


def _words(data: bytes) -> np.ndarray:
    """The 8 bytes at each position as one number."""
    n = len(data) - 7
    if n <= 0:
        return np.zeros(0, dtype=np.uint64)
    out = np.empty(n, dtype=np.uint64)
    for k in range(8):
        part = np.frombuffer(data, dtype="<u8", offset=k, count=(len(data) - k) // 8)
        out[k::8] = part[: len(out[k::8])]
    return out


_MIX = np.uint64(0x9E3779B97F4A7C15)
_MIX_2 = np.uint64(0xC2B2AE3D27D4EB4F)


def qgrams(data: bytes) -> np.ndarray:
    """A 32-bit hash of the q-gram at each position, never 0: equal q-grams are equal, others hardly ever (more shared at worst)."""
    return ((_words(data) * _MIX) >> np.uint64(32)).astype(np.uint32) | np.uint32(1)


def pieces_of(data: bytes, length: int) -> np.ndarray:
    """A 64-bit hash of the ``length`` (8 to 16) bytes at each position."""
    w = _words(data)
    n = len(data) - length + 1
    if n <= 0:
        return np.zeros(0, dtype=np.uint64)
    x = (w[:n] ^ (w[length - 8 : length - 8 + n] * _MIX_2)) * _MIX
    return x ^ (x >> np.uint64(29))


@dataclass
class Segment:
    data: bytes
    items: list[int] = field(default_factory=list)
    whole: bool = False  # a short item between two blanks

    @property
    def edits(self) -> int:
        if self.whole:
            return int(len(self.data) - 2 >= ONE_EDIT)
        return len(self.data) // EDIT_SHARE

    @property
    def bound(self) -> int:
        return len(self.data) - Q + 1 - self.edits * Q

    @property
    def piece(self) -> int:
        return min(PIECE_BYTES, len(self.data) // (self.edits + 1))


@dataclass
class Match:
    item: int
    start: int
    end: int
    edits: int


def segments(items: list[tuple[int, str | None]]) -> list[Segment]:
    """Overlapping segments of the folded items, equal ones once; the last one of an item ends at its end. Items shorter
    than a q-gram have none (see ``whole_texts``)."""
    out: dict[tuple[bytes, bool], Segment] = {}
    for item, text in items:
        data = fold(text)
        if len(data) < Q:
            continue
        if len(data) < LEAST:
            parts = [(b" " + data + b" ", True)]
        else:
            last = max(0, len(data) - SEGMENT)
            parts = [(data[a : a + SEGMENT], False) for a in sorted({*range(0, last, SEGMENT // 2), last})]
        for key in parts:
            s = out.setdefault(key, Segment(key[0], [], key[1]))
            if item not in s.items[-1:]:
                s.items.append(item)
    return list(out.values())


def whole_texts(items: list[tuple[int, str | None]]) -> dict[bytes, list[int]]:
    """Items that are shorter than a q-gram, by their folded text."""
    out: dict[bytes, list[int]] = {}
    for item, text in items:
        data = fold(text)
        if 0 < len(data) < Q:
            out.setdefault(data, []).append(item)
    return out


def _regions(found: list[tuple[int, int, int, int]]) -> list[Match]:
    """(start, end, item, edits) with overlapping stretches of an item as one."""
    out: list[Match] = []
    for lo, hi, item, edits in sorted(found, key=lambda x: (x[2], x[0], x[1])):
        last = out[-1] if out else None
        if last is not None and last.item == item and lo <= last.end:
            last.end, last.edits = max(last.end, hi), min(last.edits, edits)
        else:
            out.append(Match(item, lo, hi, edits))
    return sorted(out, key=lambda m: (m.start, m.item, m.end))


@dataclass
class Index:
    """Places of every piece of the segments and the segments' q-grams, for one block of the benchmark."""

    segments: list[Segment]
    tiny: dict[bytes, list[int]] = field(default_factory=dict)

    def __post_init__(self):
        self.edits = np.array([s.edits for s in self.segments], dtype=np.int64)
        self.bound = np.array([s.bound for s in self.segments], dtype=np.int64)
        self.length = np.array([len(s.data) for s in self.segments], dtype=np.int64)
        self.places = self.length - Q + 1
        self.most = int(self.length.max(initial=Q))
        self.bytes = np.zeros((len(self.segments), self.most), dtype=np.uint8)
        self.grams = np.zeros((len(self.segments), self.most - Q + 1), dtype=np.uint32)
        for i, s in enumerate(self.segments):
            self.bytes[i, : len(s.data)] = np.frombuffer(s.data, dtype=np.uint8)
            g = qgrams(s.data)
            self.grams[i, : len(g)] = g
        # by length of the pieces: a filter of their hashes, the hashes in order, and where their places begin
        self.tables: dict[int, tuple[int, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]] = {}
        size = np.array([s.piece for s in self.segments], dtype=np.int64)
        for length in np.unique(size).tolist():
            of = np.flatnonzero(size == length)
            hashes, segment, place = [], [], []
            for i in of.tolist():
                at = np.arange(self.edits[i] + 1) * length
                hashes.append(pieces_of(self.segments[i].data, length)[at])
                segment.append(np.full(len(at), i))
                place.append(at)
            every = np.concatenate(hashes)
            order = np.argsort(every, kind="stable")
            key, first = np.unique(every[order], return_index=True)
            bits = max(16, min(26, int(len(key) * 16).bit_length()))
            known = np.zeros(1 << bits, dtype=bool)
            known[key >> np.uint64(64 - bits)] = True
            self.tables[length] = bits, known, key, np.append(first, len(every)), np.concatenate(segment)[order], np.concatenate(place)[order]

    def search(self, data: bytes) -> list[Match]:
        return self.search_many([data])[0]

    def search_many(self, texts: list[bytes]) -> list[list[Match]]:
        """For each folded document (without blanks at its ends) all regions within the edit budget of a segment, by item.

        Short documents are searched together, longer ones than ``PIECE`` in overlapping pieces.
        """
        found: list[list[tuple[int, int, int, int]]] = [[(0, len(x), i, 0) for i in self.tiny.get(x, ())] for x in texts]
        held: list[tuple[int, int, int]] = []  # document, where its part begins in it, and where in the joined text
        parts: list[bytes] = []
        size = 0

        def run() -> None:
            begin = np.array([at for _, _, at in held])
            for s, lo, hi, edits in self._search(b"".join(parts) + b"\0" * GAP) if parts else ():
                doc, off, at = held[max(0, int(np.searchsorted(begin, (lo + hi) // 2, side="right")) - 1)]
                # to the place in the document, without the blank before it, and without those around a short item
                inner = int(self.segments[s].whole)
                lo, hi = (max(0, min(x - at + off - 1, len(texts[doc]))) for x in (lo + inner, hi - inner))
                found[doc] += [(lo, hi, i, edits) for i in self.segments[s].items]
            held.clear()
            parts.clear()

        step = PIECE - 4 * SEGMENT
        for doc, data in enumerate(texts if self.segments else ()):
            if len(data) < Q:
                continue
            data = b" " + data + b" "
            for off in range(0, max(1, len(data) - 4 * SEGMENT), step):
                part = data[off : off + PIECE]
                if parts and size + len(part) > PIECE:
                    run()
                    size = 0
                # bands begin at the same places of a document wherever it lies
                at = -(-(size + GAP) // ALIGN) * ALIGN
                held.append((doc, off, at))
                parts += [b"\0" * (at - size), part]
                size = at + len(part)
        run()
        return [_regions(x) for x in found]

    def _named(self, data: bytes) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(segment, least diagonal of a band) pairs that a shared piece names, in slices of bounded size."""
        for length, (bits, known, key, first, segment, place) in self.tables.items():
            h = pieces_of(data, length)
            at = np.flatnonzero(known[h >> np.uint64(64 - bits)])
            where = np.searchsorted(key, h[at])
            where[where == len(key)] = 0
            real = key[where] == h[at]
            at, where = at[real], where[real]
            times = first[where + 1] - first[where]
            total = np.concatenate([[0], np.cumsum(times)])
            a = 0
            while a < len(at):
                # at least one position, else as many as fit
                b = max(a + 1, int(np.searchsorted(total, total[a] + SLICE, side="right")) - 1)
                n = times[a:b]
                entry = np.repeat(first[where[a:b]] - (np.cumsum(n) - n), n) + np.arange(n.sum())
                seg = segment[entry]
                step = self.edits[seg] + 1
                band = (np.repeat(at[a:b], n) - place[entry] + self.most) // step + 1
                both = np.unique(np.concatenate([seg << 32 | band, seg << 32 | (band - 1)]))
                seg, band = both >> 32, both & 0xFFFFFFFF
                yield seg, (band - 1) * (self.edits[seg] + 1) - self.most
                a = b

    def _search(self, data: bytes) -> list[tuple[int, int, int, int]]:
        pad = 2 * self.most + 4
        grams = padded = None
        found: list[np.ndarray] = []
        for seg, low in self._named(data):
            if padded is None:
                padded = np.zeros(len(data) + 2 * pad, dtype=np.uint32)
                grams = qgrams(data)
                padded[pad : pad + len(grams)] = grams
                # sums of q-gram hashes with powers of an odd number: a window's sum, shifted to its begin, tells windows apart
                powers = _powers(len(padded))
                sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(padded.astype(np.uint64) * _MIX * powers[0], dtype=np.uint64)])
            width = self.places[seg] + 2 * (self.edits[seg] + 1) - 1
            for a in range(0, len(seg), BANDS):
                s, lo, w = seg[a : a + BANDS], low[a : a + BANDS], width[a : a + BANDS]
                begin = lo + pad
                mark = (sums[begin + w] - sums[begin]) * powers[1][begin]
                # a band whose first or last columns lie outside the text is like no other
                mark = np.where((lo < 0) | (lo + w > len(grams)), begin.astype(np.uint64), mark)
                _, pick, back = np.unique((mark ^ (mark >> np.uint64(31))) * _MIX_2 + s.astype(np.uint64) * _MIX, return_index=True, return_inverse=True)
                got = self._verified(data, padded, pad, s[pick], lo[pick])[back]
                hit = got[:, 2] >= 0
                if hit.any():
                    rows = got[hit]
                    found.append(np.column_stack([s[hit], lo[hit] + rows[:, 0], lo[hit] + rows[:, 1], rows[:, 2]]))
        if not found:
            return []
        rows = np.unique(np.concatenate(found), axis=0)
        # overlapping stretches of a segment are one
        out: list[list[int]] = []
        for s, lo, hi, e in rows.tolist():
            if out and out[-1][0] == s and lo <= out[-1][2]:
                out[-1][2], out[-1][3] = max(out[-1][2], hi), min(out[-1][3], e)
            else:
                out.append([s, lo, hi, e])
        return [tuple(x) for x in out]

    def _verified(self, data: bytes, padded: np.ndarray, pad: int, seg: np.ndarray, low: np.ndarray) -> np.ndarray:
        """For bands with these least diagonals: start and end of the best stretch, less the diagonal, and its edits; edits are -1 if too many."""
        out = np.full((len(seg), 3), -1, dtype=np.int64)
        shared = np.zeros(len(seg), dtype=np.int64)
        for k in np.unique(self.edits[seg]).tolist():
            for a in range(0, len(of := np.flatnonzero(self.edits[seg] == k)), 2048):
                rows = of[a : a + 2048]
                grams = self.grams[seg[rows]]
                at = (low[rows] + pad)[:, None] + np.arange(grams.shape[1])
                there = np.zeros(grams.shape, dtype=bool)
                for c in range(2 * (k + 1)):
                    there |= padded[at + c] == grams
                shared[rows] = (there & (grams > 0)).sum(axis=1)
        rows = np.flatnonzero(shared >= self.bound[seg])
        if len(rows):
            text = np.zeros(len(data) + 2 * pad, dtype=np.uint8)  # folded texts have no byte 0
            text[pad : pad + len(data)] = np.frombuffer(data, dtype=np.uint8)
            for k in np.unique(self.edits[seg[rows]]).tolist():
                of = rows[self.edits[seg[rows]] == k]
                for a in range(0, len(of), 1024):
                    part = of[a : a + 1024]
                    out[part] = self._align(text, pad, len(data), k, seg[part], low[part])
        return out

    def _align(self, text: np.ndarray, pad: int, size: int, k: int, seg: np.ndarray, low: np.ndarray) -> np.ndarray:
        """Banded alignment of many bands at once, by edits: for each number of edits and diagonal of the band the furthest
        segment byte that is reached, as matches along a diagonal are free."""
        m, rows, width = self.length[seg], int(self.length[seg].max()), 2 * (k + 1)
        window = text[(low + pad)[:, None] + np.arange(rows + width - 1)]
        same = np.lib.stride_tricks.sliding_window_view(window, rows, axis=1) == self.bytes[seg, None, :rows]
        # by diagonal and segment byte: the next one that differs
        stop = np.full((len(seg), width, rows + 1), rows, dtype=np.int16)
        stop[:, :, :rows] = np.where(same, rows, np.arange(rows))
        stop = np.minimum.accumulate(stop[:, :, ::-1], axis=2)[:, :, ::-1]
        column = np.arange(width)
        begin = low[:, None] + column
        # no more segment bytes than the segment has, and than the text has on the diagonal
        most = np.minimum(m[:, None], size - begin)
        out = np.full((len(seg), 3), -1, dtype=np.int64)
        far = np.where((begin >= 0) & (most >= 0), 0, -1)
        origin = np.broadcast_to(column, far.shape).copy()
        open_ = np.ones(len(seg), dtype=bool)
        for e in range(k + 1):
            if e:
                both = np.stack([far, np.roll(far, 1, axis=1), np.roll(far, -1, axis=1)])
                both[1, :, 0] = both[2, :, -1] = -1
                # a differing byte, a text byte without a segment byte, a segment byte without a text byte
                both[0] += both[0] >= 0
                both[2] += both[2] >= 0
                from_ = np.stack([origin, np.roll(origin, 1, axis=1), np.roll(origin, -1, axis=1)])
                both = np.minimum(both, most)
                best = both.argmax(axis=0)[None]
                far, origin = np.take_along_axis(both, best, axis=0)[0], np.take_along_axis(from_, best, axis=0)[0]
            reach = np.minimum(np.take_along_axis(stop, np.maximum(far, 0)[:, :, None], axis=2)[:, :, 0], most)
            far = np.where(far >= 0, np.maximum(far, reach), -1)
            ends = (far == m[:, None]) & open_[:, None]
            done = np.flatnonzero(ends.any(axis=1))
            c = ends[done].argmax(axis=1)
            out[done] = np.column_stack([origin[done, c], m[done] + c, np.full(len(done), e)])
            open_[done] = False
            if not open_.any():
                break
        return out


_KEPT_POWERS: list[np.ndarray] = [np.zeros(0, np.uint64)] * 2
_BASE = 0xD6E8FEB86659FD93


def _powers(n: int) -> list[np.ndarray]:
    """Powers of an odd number modulo 2^64, and of its inverse."""
    if len(_KEPT_POWERS[0]) < n:
        for k, base in enumerate((_BASE, pow(_BASE, -1, 1 << 64))):
            x = np.full(n, base, dtype=np.uint64)
            x[0] = 1
            _KEPT_POWERS[k] = np.multiply.accumulate(x)
    return [x[:n] for x in _KEPT_POWERS]


def blocks(benchmark: DataFrame, *, item_col: str = "item_id", text_col: str = "text") -> Iterator[Index]:
    """The benchmark in blocks of at most ``BLOCK_BYTES``, streamed to the driver one partition at a time."""
    held, size = [], 0
    rows = benchmark.select(F.col(item_col).cast("long").alias("item"), F.col(text_col).cast("string").alias("text")).where("text is not null and item is not null")
    for row in rows.toLocalIterator():
        if held and size + len(row.text) > BLOCK_BYTES:
            yield Index(segments(held), whole_texts(held))
            held, size = [], 0
        held.append((row.item, row.text))
        size += len(row.text)
    if held:
        yield Index(segments(held), whole_texts(held))


_MATCHES = pa.list_(pa.struct([("item_id", pa.int64()), ("start", pa.int64()), ("end", pa.int64()), ("edits", pa.int32())]))


def find(docs: DataFrame, benchmark: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, matches) of every row: item_id, range in the folded text, and edits of each found segment."""
    rows = text_columns(docs, id_col, text_col)
    spark = docs.sparkSession
    schema = "doc_id long, text string, matches array<struct<item_id:long,start:long,end:long,edits:int>>"
    rows = rows.select("doc_id", "text", F.array().cast("array<struct<item_id:long,start:long,end:long,edits:int>>").alias("matches"))
    for index in blocks(benchmark):
        rows = rows.mapInArrow(_searcher(spark.sparkContext.broadcast(index)), schema)
    return rows.select("doc_id", "matches")


def _searcher(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            now = batch.column(2).to_pylist()
            for i, got in enumerate(shared.value.search_many([fold(x.as_py()) for x in batch.column(1)])):
                now[i] = now[i] + [{"item_id": m.item, "start": m.start, "end": m.end, "edits": m.edits} for m in got]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(now, _MATCHES)], ["doc_id", "text", "matches"])

    return run


def clean_rows(docs: DataFrame, benchmark: DataFrame, *, text_col: str = "text") -> DataFrame:
    """Rows of ``docs`` without any benchmark segment, with their own columns, in one pass for each block."""
    spark = docs.sparkSession
    for index in blocks(benchmark):
        shared = spark.sparkContext.broadcast(index)

        @F.pandas_udf("boolean")
        def clean(texts, shared=shared):
            return pd.Series([not x for x in shared.value.search_many([fold(x) for x in texts])], index=texts.index)

        docs = bounded_batches(docs).where(clean(F.col(text_col).cast("string")))
    return docs


def op1_decontamination_qgram(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))
    items = F.array_sort(F.array_distinct(F.transform("matches", lambda m: m["item_id"])))
    return found.select("doc_id", (F.size("matches") > 0).alias("contaminated"), items.alias("item_ids"), F.size("matches").alias("n_regions"))
