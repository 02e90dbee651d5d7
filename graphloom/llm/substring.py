"""Substring dedup by seed and extend, on words.

Seeds are winnowed anchors: the least hash of the `gram`-word sequences in each window of `width` words. Around a
seed the text is extended both ways as far as its windows reach (a unit). Units with equal words, and so all their
windows, repeat; where texts share a seed but not the unit, the windows themselves are compared. A window that
starts earlier elsewhere (in a document of smaller id, or earlier in its own) covers words to remove; overlapping
windows join to the maximal repeats.

1. Seeds are counted; those met once are out. 2. What stays is summed by (seed, unit) to the least document, so a
passage that many documents share is one row before any join, and each occurrence is held against that one row:
no pairs of documents are formed. 3. Documents with contested seeds give the windows of those units, which are
summed the same way. 4. Documents with something to remove meet their text again; all others are done in the scan.

Before seeds or texts are shuffled, a bitmap of fixed size (`filter_bits`, 16 MB) drops what cannot match. Where it
fills up it drops less, and results stay the same.

A null text has no words. A null id comes after all others. Rows that share an id count as one place: none of them
is earlier than another. Fewer than `width` words: nothing to remove. Extra columns are left out.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .anchors import Ranges, units, word_hashes
from .common import cut

LAST = (1 << 63) - 1


# ---- one text -----------------------------------------------------------------------------------


class Doc:
    """The words of one text, its units and windows."""

    def __init__(self, text: bytes | None, width: int, gram: int):
        self.words, self.width = (text or b"").split(), width
        self.hashes = word_hashes(self.words)
        self.first, self.count, self.seed = units(self.hashes, width, gram)
        self._ranges = None

    @property
    def ranges(self) -> Ranges:
        if self._ranges is None:
            self._ranges = Ranges(self.hashes)
        return self._ranges

    def unit_hashes(self) -> np.ndarray:
        return self.ranges.of(self.first, self.first + self.count + self.width - 1)

    def windows(self, starts: np.ndarray) -> np.ndarray:
        return self.ranges.of(starts, starts + self.width)

    def own_repeats(self) -> np.ndarray:
        """Starts of windows that the text has had before."""
        starts = np.arange(max(0, len(self.words) - self.width + 1))
        if len(starts) < 2:
            return starts[:0]
        _, first = np.unique(self.windows(starts), return_index=True)
        again = np.ones(len(starts), bool)
        again[first] = False
        return starts[again]

    def cover(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """A flag for each word in one of the ranges."""
        steps = np.zeros(len(self.words) + 1, np.int64)
        np.add.at(steps, starts, 1)
        np.add.at(steps, ends, -1)
        return np.cumsum(steps[:-1]) > 0


def _digest(doc: Doc, gone: np.ndarray) -> tuple[int, int, bytes]:
    kept = [w for w, x in zip(doc.words, gone.tolist()) if not x] if gone.any() else doc.words
    return len(doc.words), int(gone.sum()), b" ".join(kept)


def _ids(b: pa.RecordBatch, column: str = "id") -> np.ndarray:
    return b.column(column).to_numpy(zero_copy_only=False).astype(np.int64)


def _binary(b: pa.RecordBatch, column: str = "text") -> Iterator[bytes | None]:
    return (x.as_py() for x in b.column(column).cast(pa.binary()))


# ---- bounded filters ----------------------------------------------------------------------------


def bitmap(df: DataFrame, column: str, bits: int) -> bytes:
    """A bitmap of 2 ** bits bits with the low bits of every value of a column (hashes, long)."""
    low = F.col(column).bitwiseAND(F.lit((1 << bits) - 1))
    parts = df.select(F.shiftright(low, 15).alias("part"), low.bitwiseAND(F.lit(32767)).alias("bit"))
    rows = parts.groupBy("part").agg(F.bitmap_construct_agg("bit").alias("bits")).toLocalIterator()
    out = np.zeros((max(1, 1 << (bits - 15)), 4096), np.uint8)
    for r in rows:  # 2 ** (bits - 15) rows of 4 KB at most
        out[r["part"]] = np.frombuffer(r["bits"], np.uint8)
    return out.tobytes()


def _holds(bits: np.ndarray, h: np.ndarray) -> np.ndarray:
    h = h.astype(np.int64, copy=False).view(np.uint64) & np.uint64(len(bits) * 8 - 1)
    return (bits[(h >> np.uint64(3)).astype(np.int64)] >> (h & np.uint64(7)).astype(np.uint8)) & 1 == 1


# ---- passes over the texts ----------------------------------------------------------------------


def _prepared(docs: DataFrame, key: str, text: str) -> DataFrame:
    return docs.select(F.coalesce(F.col(key).cast("long"), F.lit(LAST)).alias("id"), F.col(text).cast("string").alias("text"))


def _seeds(width: int, gram: int, passing=None):
    """(seed) for each unit of each text, or (seed, unit, id) of those whose seed passes the filter; once for a text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = np.frombuffer(passing.value, np.uint8) if passing is not None else None
        for b in batches:
            seeds, found, ids = [], [], []
            for i, text in zip(_ids(b), _binary(b)):
                doc = Doc(text, width, gram)
                if not len(doc.first):
                    continue
                s, u = doc.seed.view(np.int64), doc.unit_hashes().view(np.int64)
                _, once = np.unique(u, return_index=True)
                s, u = s[once], u[once]
                if bits is not None:
                    ok = _holds(bits, s)
                    s, u = s[ok], u[ok]
                seeds.append(s)
                found.append(u)
                ids.append(np.full(len(s), i))
            if not seeds:
                continue
            seeds = pa.array(np.concatenate(seeds))
            if bits is None:
                yield pa.RecordBatch.from_arrays([seeds], names=["seed"])
            else:
                yield pa.RecordBatch.from_arrays([seeds, pa.array(np.concatenate(found)), pa.array(np.concatenate(ids))], names=["seed", "unit", "id"])

    return run


def _alone(width: int, gram: int):
    """The result of each text as if it were the only one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for text in _binary(b):
                doc = Doc(text, width, gram)
                again = doc.own_repeats()
                n, gone, kept = _digest(doc, doc.cover(again, again + width))
                rows.append((n, gone, hashlib.sha256(kept).hexdigest()))
            yield _results(b.column("id"), rows)

    return run


def _results(ids: pa.Array, rows: list[tuple]) -> pa.RecordBatch:
    n, gone, sha = zip(*rows) if rows else ((), (), ())
    return pa.RecordBatch.from_arrays([ids, pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(sha, pa.string())], names=["id", "n_words", "n_removed", "kept_sha256"])


def _contested(width: int, gram: int):
    """(window, id, start) of the windows of the units named in `units`."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = [], [], []
            for i, text, named in zip(_ids(b), _binary(b), b.column("units")):
                doc = Doc(text, width, gram)
                at = np.flatnonzero(np.isin(doc.unit_hashes().view(np.int64), named.values.to_numpy()))
                n = doc.count[at]
                starts = np.repeat(doc.first[at] - np.cumsum(n) + n, n) + np.arange(n.sum())
                for x, y in zip(out, (doc.windows(starts).view(np.int64), np.full(len(starts), i), starts)):
                    x.append(y)
            if out[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in out], names=["window", "id", "start"])

    return run


def _removal(width: int, gram: int, texts: bool):
    """The result of texts with the units and window starts that repeat, and what they repeat of themselves."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows, kept_texts = [], []
            for text, named, starts in zip(_binary(b), b.column("units"), b.column("starts")):
                doc = Doc(text, width, gram)
                begin, end = [doc.own_repeats()], []
                end.append(begin[0] + width)
                if named.is_valid and len(named):
                    at = np.isin(doc.unit_hashes().view(np.int64), named.values.to_numpy())
                    begin.append(doc.first[at])
                    end.append((doc.first + doc.count + width - 1)[at])
                if starts.is_valid and len(starts):
                    s = starts.values.to_numpy().astype(np.int64)
                    begin.append(s)
                    end.append(s + width)
                n, gone, kept = _digest(doc, doc.cover(np.concatenate(begin), np.concatenate(end)))
                rows.append((n, gone, hashlib.sha256(kept).hexdigest()))
                kept_texts.append(kept.decode())
            out = _results(b.column("id"), rows)
            yield out.append_column("kept", pa.array(kept_texts, pa.string())) if texts else out

    return run


def _matching(passing):
    """Rows whose hash passes the filter."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = np.frombuffer(passing.value, np.uint8)
        for b in batches:
            yield b.filter(pa.array(_holds(bits, _ids(b, "h")))).select(["id", "text"])

    return run


# ---- the whole ----------------------------------------------------------------------------------


def repeats(docs: DataFrame, key: str = "doc_id", text: str = "text", width: int = 20, gram: int = 6, filter_bits: int = 27) -> DataFrame:
    """(id, units, starts): for each document with words that repeat another document's, what repeats."""
    spark = docs.sparkSession
    sc, rows = spark.sparkContext, _prepared(docs, key, text)
    counted = rows.mapInArrow(_seeds(width, gram), "seed long").groupBy("seed").agg(F.count(F.lit(1)).alias("n"))
    shared = sc.broadcast(bitmap(counted.where("n > 1"), "seed", filter_bits))  # of fixed size
    met = cut(rows.mapInArrow(_seeds(width, gram, shared), "seed long, unit long, id long"), "met")
    least = cut(met.groupBy("seed", "unit").agg(F.min("id").alias("least")), "least")
    # a unit is a repeat in every document but the least
    again = met.join(least, ["seed", "unit"]).where("id > least").groupBy("id").agg(F.collect_list("unit").alias("units"))
    again = cut(again, "again")
    # seeds with more than one unit: their windows are compared, from the first document of each unit
    several = cut(least.groupBy("seed").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("seed"), "several")
    named = cut(least.join(several, "seed").groupBy(F.col("least").alias("id")).agg(F.collect_list("unit").alias("units")), "named")
    found = _with_text(rows, named, filter_bits).mapInArrow(_contested(width, gram), "window long, id long, start long")
    windows = cut(found, "windows")
    first = cut(windows.groupBy("window").agg(F.min("id").alias("least"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n"), "first")
    starts = windows.join(first, "window").where("id > least").groupBy("id").agg(F.collect_list("start").alias("starts"))
    return cut(again.join(cut(starts, "starts"), "id", "full"), "repeats")


def _with_text(rows: DataFrame, named: DataFrame, filter_bits: int) -> DataFrame:
    sc = rows.sparkSession.sparkContext
    ids = sc.broadcast(bitmap(named.select(F.xxhash64("id").alias("h")), "h", filter_bits))  # of fixed size
    some = rows.select("id", "text", F.xxhash64("id").alias("h")).mapInArrow(_matching(ids), "id long, text string")
    return some.join(named, "id")


_RESULT = "id long, n_words long, n_removed long, kept_sha256 string"


def remove_repeats(docs: DataFrame, key: str = "doc_id", text: str = "text", width: int = 20, gram: int = 6, filter_bits: int = 27) -> DataFrame:
    """key, n_words, n_removed, kept_sha256 for each row of docs."""
    rows, found = _prepared(docs, key, text), repeats(docs, key, text, width, gram, filter_bits)
    changed = cut(_with_text(rows, found, filter_bits).mapInArrow(_removal(width, gram, False), _RESULT), "changed")
    alone = rows.mapInArrow(_alone(width, gram), _RESULT)
    both = alone.join(changed.select("id").distinct(), "id", "left_anti").unionByName(changed)
    return both.select(F.when(F.col("id") != LAST, F.col("id")).alias(key), "n_words", "n_removed", "kept_sha256")


def kept_texts(docs: DataFrame, key: str = "doc_id", text: str = "text", width: int = 20, gram: int = 6, filter_bits: int = 27) -> DataFrame:
    """key, n_removed, kept (the words that stay, by one blank) for each row of docs."""
    rows, found = _prepared(docs, key, text), repeats(docs, key, text, width, gram, filter_bits)
    left = rows.join(found, "id", "left").select("id", "text", "units", "starts")
    out = left.mapInArrow(_removal(width, gram, True), _RESULT + ", kept string")
    return out.select(F.when(F.col("id") != LAST, F.col("id")).alias(key), "n_removed", "kept")
