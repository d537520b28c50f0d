"""Language identification with bit-sliced Bloom filters of character n-grams.

Each learned language has a set of its typical n-grams. One table of bitmasks holds the Bloom filters of all languages
side by side: slot p's mask has bit l set if language l's filter has position p set. An n-gram's languages are the AND
of the masks at its hash positions, so one lookup answers for all languages at once. For each text the set bits are
counted by language; a language whose filter is a share f full answers yes by chance with f^HASHES, so its count is
corrected to (hits - n f^H) / (1 - f^H). The largest corrected count decides.

Fit: only text and non-null lang of rows that are not held out, of at most about ``TRAIN_DOCS`` such rows a language, chosen by hash
of the id, so a rare language is learnt from all that there is. n-gram counts stay distributed. An n-gram is typical of a language if its
share there, times the part of its shares over all languages that is this one's, reaches ``TYPICAL``; the shares of a language sum
to 1, so at most 1 / ``TYPICAL`` of its n-grams come to the driver, whatever the input. Masks have as many 64-bit words as the languages need.

Defined results: ``und`` with score 0 for null texts, texts without a letter (digits, numerals and fractions are none), and if nothing
could be learnt. Ties go to the language that is first in order. A text with letters but without any learned n-gram gets the first
most frequent learned language with score 0. Texts are read whole; an empty table gives an empty table.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bounded_batches, held_out, materialize, pieces, read, segment_sums, text_columns

#: labelled rows of each language that the fit takes at most (expected number)
TRAIN_DOCS = 10_000
#: least weight of an n-gram among those of a language, which sum to 1 at most
TYPICAL = 2e-5
#: lengths of n-grams, in characters; a word's ends count as a space
LENGTHS = (2, 3, 4)
#: bits of a filter for each n-gram in it
ROOM = 16
HASHES = 2
UND = "und"

# Fixed odd multipliers of the hash.
_MIX = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93], dtype=np.uint64)
#: by code point, whether it is a letter; numerals and fractions are none
_IS_LETTER = np.fromiter(map(str.isalpha, map(chr, range(sys.maxunicode + 1))), dtype=bool, count=sys.maxunicode + 1)


def gram_hashes(texts: list[str]) -> tuple[list[np.ndarray], np.ndarray]:
    """For each n, the 64-bit hashes of all n-grams over words of letters (a space between), and where each text begins.

    The arrays run over all texts; n-grams that cross from one text into the next are left out by a mask of value 0.
    """
    spaced = [f" {x.lower()} " for x in texts]
    lengths = np.fromiter(map(len, spaced), dtype=np.int64, count=len(spaced))
    code = np.frombuffer("".join(spaced).encode("utf-32-le", "replace"), dtype="<u4")
    space = ~_IS_LETTER[code]
    # one space for a run of other characters; a text begins with one of its own
    keep = ~(space & np.concatenate([[False], space[:-1]]))
    keep[(np.cumsum(lengths) - lengths)[: len(lengths)]] = True
    lengths = segment_sums(keep, lengths)
    code = np.where(space, np.uint64(32), code.astype(np.uint64))[keep]
    space = code == 32
    out, h = [], code * _MIX[0]
    for n in range(2, max(LENGTHS) + 1):
        if len(code) < n:
            out += [np.zeros(len(code), dtype=np.uint64)] * (n in LENGTHS)
            continue
        h = (h[:-1] ^ (h[:-1] >> np.uint64(29))) * _MIX[1] + code[n - 1 :] * _MIX[2]
        if n in LENGTHS:
            # no space inside: an n-gram is within one word and its ends, and so within one text
            bad = space[:-1] & space[1:] if n == 2 else np.zeros(len(h), dtype=bool)
            for k in range(1, n - 1):
                bad |= space[k : k + len(h)]
            g = (h ^ (h >> np.uint64(32))) * _MIX[3] | np.uint64(1)
            g[bad] = 0
            out.append(np.concatenate([g, np.zeros(n - 1, dtype=np.uint64)]))
    return out, lengths


@dataclass
class Filters:
    languages: list[str]
    tables: list[np.ndarray]  # masks by position, for each 64 languages; the least unsigned type that holds them
    chance: np.ndarray  # by language, the chance of a false yes
    default: str

    def masks(self, grams: np.ndarray) -> list[np.ndarray]:
        """For each n-gram hash the languages whose filters hold it, as bitmasks of 64 languages each."""
        out = []
        for table in self.tables:
            shift = np.uint64(65 - len(table).bit_length())
            m = table[(grams >> shift).astype(np.intp)]
            for k in range(1, HASHES):
                m = m & table[((grams * _MIX[k]) >> shift).astype(np.intp)]
            out.append(m)
        return out

    def predict(self, texts: list[str]) -> list[tuple[str, float]]:
        if not self.languages:
            return [(UND, 0.0)] * len(texts)
        hits, total = np.zeros((len(texts), len(self.languages))), np.zeros(len(texts))
        grams, lengths = gram_hashes(texts)
        for g in grams:
            there = g != 0
            total += segment_sums(there, lengths)
            for w, m in enumerate(self.masks(g)):
                m = np.where(there, m, 0)
                for j in range(min(64, len(self.languages) - 64 * w)):
                    hits[:, 64 * w + j] += segment_sums((m >> m.dtype.type(j)) & m.dtype.type(1), lengths)
        right = np.maximum(0.0, (hits - total[:, None] * self.chance) / (1 - self.chance))
        best, top, rest = right.argmax(axis=1), right.max(axis=1), right.sum(axis=1)
        out = []
        for i, text in enumerate(texts):
            if not has_letter(text):
                out.append((UND, 0.0))
            elif not top[i]:
                out.append((self.default, 0.0))
            else:
                out.append((self.languages[best[i]], float(top[i] / rest[i])))
        return out


def has_letter(text: str | None) -> bool:
    return bool(text) and any(map(str.isalpha, text))


def build(top: list[tuple[str, int]], sizes: dict[str, int]) -> Filters:
    """Filters from (language, signed n-gram hash) rows and the number of training rows by language."""
    held: dict[str, list[int]] = {}
    for lang, gram in top:
        held.setdefault(lang, []).append(gram)
    languages = sorted(held)
    bits = max(18, (ROOM * max(map(len, held.values()), default=1)).bit_length())
    shift = np.uint64(64 - bits)
    tables, fill = [], []
    for w in range(0, len(languages), 64):
        part = languages[w : w + 64]
        kind = next(t for t, width in ((np.uint8, 8), (np.uint16, 16), (np.uint32, 32), (np.uint64, 64)) if len(part) <= width)
        table = np.zeros(1 << bits, dtype=kind)
        for j, lang in enumerate(part):
            g = np.array(held[lang], dtype=np.int64).view(np.uint64)
            for k in range(HASHES):
                np.bitwise_or.at(table, ((g * _MIX[k] if k else g) >> shift).astype(np.intp), kind(1 << j))
        fill += [((table >> kind(j)) & kind(1)).mean() for j in range(len(part))]
        tables.append(table)
    return Filters(languages, tables, np.array(fill) ** HASHES, max(sorted(sizes), key=sizes.get) if sizes else UND)


def fit(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", bound: int = TRAIN_DOCS) -> Filters:
    rows = bounded_batches(docs).select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"), F.col(lang_col).cast("string").alias("lang"))
    rows = rows.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")))
    # a row's chance to be taken follows from its language's number of rows: one number a language
    number = materialize(rows.groupBy("lang").agg(F.count("*").alias("rows")), "languages")
    hashed = F.pmod(F.xxhash64(F.coalesce(F.col("doc_id").cast("string"), F.col("text")), F.lit(17)), F.lit(1 << 40))
    train = rows.join(number, "lang").where(hashed < F.col("rows").cast("double") ** -1 * float(bound << 40)).select("lang", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            langs = batch.column(0).to_pylist()
            texts = batch.column(1).to_pylist()
            for lang in sorted(set(langs)):
                for start, part in pieces([x for x, y in zip(texts, langs, strict=True) if y == lang]):
                    g = np.concatenate(gram_hashes(part)[0])
                    g, n = np.unique(g[g != 0], return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(g), pa.string()), pa.array(g.view(np.int64)), pa.array(n.astype(np.int64))], ["lang", "gram", "n"])

    counts = materialize(train.mapInArrow(run, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n")), "grams")
    sizes = {r.lang: r["rows"] for r in number.collect()}  # one row a language
    # typical n-grams: the frequent ones of each language that it has more of than the others do
    per = counts.groupBy("lang").agg(F.sum("n").alias("total"))
    share = counts.join(per, "lang").select("lang", "gram", (F.col("n") / F.col("total")).alias("share"))
    others = share.groupBy("gram").agg(F.sum("share").alias("all"))
    top = share.join(others, "gram").where(F.col("share") * F.col("share") / F.col("all") >= TYPICAL).select("lang", "gram").collect()
    return build([(r.lang, r.gram) for r in top], sizes)


def identify(docs: DataFrame, filters: Filters, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, lang_pred, score): the score is the decided language's part of all corrected counts."""
    shared = docs.sparkSession.sparkContext.broadcast(filters)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(1).to_pylist()
            langs, scores = [], []
            for start, part in pieces(texts):
                for lang, score in shared.value.predict(part):
                    langs.append(lang)
                    scores.append(score)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(langs, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "lang_pred", "score"])

    return text_columns(docs, id_col, text_col).mapInArrow(run, "doc_id long, lang_pred string, score double")


def op6_language_bitmask(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    return identify(docs, fit(docs)).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")
