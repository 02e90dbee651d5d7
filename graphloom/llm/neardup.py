"""Near-duplicate documents by SimHash and MinHash on five-word shingles and exact Jaccard similarity.

Candidates come from two sides: the fingerprints and the trie self-join of simhash.py, here on five-word shingles, and bands of
minimum hashes for what differs in more bits; a candidate of either is a link if the Jaccard similarity is 0.8 or more.

Words are cut at ASCII white space, with A-Z in lower case; a text of fewer words than a shingle is one shingle, so that
texts without a word are equal. Of the set of shingles (64-bit hashes), BANDS * ROWS least values under different
multipliers make BANDS band keys. Two texts of similarity s share a band with chance 1 - (1 - s ** ROWS) ** BANDS, which
is 0.9996 at 0.8 and above 0.9999 from 0.83 on; all pairs that share one are verified on the whole sets (candidates.py).
Equal sets are one entry. Texts are told apart by 64-bit hashes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .anchors import _mix, gram_hashes, word_hashes
from .candidates import ArraySets, buckets, similar_components
from .common import cut, tidy
from .components import components
from .filters import passing
from .simhash import hamming_links, text_fingerprint

WIDTH, BANDS, ROWS = 5, 20, 5
_TIMES = np.random.default_rng(17).integers(0, 1 << 63, BANDS * ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def shingle_set(text: bytes | None, width: int = WIDTH) -> np.ndarray:
    """The sorted different hashes of the shingles of a text in UTF-8; one at least."""
    words = (text or b"").lower().split()  # bytes: only A-Z and ASCII white space count
    if len(words) < width:
        return word_hashes([b" ".join(words)])
    return np.unique(gram_hashes(word_hashes(words), width))


def least_values(values: np.ndarray, step: int = 256) -> np.ndarray:
    out = np.full(len(_TIMES), np.iinfo(np.uint64).max, np.uint64)
    for start in range(0, len(values), step):
        np.minimum(out, (_TIMES[:, None] * values[None, start : start + step]).min(1), out=out)
    return out


def band_keys(least: np.ndarray) -> np.ndarray:
    """A key for each band; `least` has a row for each text."""
    rows = least.reshape(len(least), BANDS, ROWS)
    key = np.broadcast_to(np.arange(BANDS, dtype=np.uint64), rows.shape[:2])
    for i in range(ROWS):
        key = _mix(key * np.uint64(0x9E3779B97F4A7C15) + rows[:, :, i])
    return key.view(np.int64)


def _signed(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[pa.RecordBatch]:
    from xxhash import xxh64_intdigest

    for b in batches:
        if not b.num_rows:
            continue
        h, fp, least = np.empty(b.num_rows, np.uint64), np.empty(b.num_rows, np.uint64), np.empty((b.num_rows, len(_TIMES)), np.uint64)
        for i, t in enumerate(b.column("text").cast(pa.binary())):
            s = shingle_set(t.as_py(), width)
            fp[i] = text_fingerprint(t.as_py(), width)
            h[i], least[i] = xxh64_intdigest(s.tobytes()), least_values(s)
        bands = pa.ListArray.from_arrays(np.arange(b.num_rows + 1, dtype=np.int32) * BANDS, pa.array(band_keys(least).ravel()))
        yield pa.RecordBatch.from_arrays([b.column(0), b.column("th"), pa.array(h.view(np.int64)), pa.array(fp.view(np.int64)), bands], names=[b.schema.names[0], "th", "h", "fp", "bands"])


def _sets(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for start in range(0, b.num_rows, 256):
            part = b.slice(start, 256)
            found = [shingle_set(t.as_py(), width).view(np.int64) for t in part.column("text").cast(pa.binary())]
            n = np.array([len(x) for x in found], np.int32)
            lists = pa.ListArray.from_arrays(np.r_[0, np.cumsum(n)].astype(np.int32), pa.array(np.concatenate(found)))
            yield pa.RecordBatch.from_arrays([part.column("h"), pa.array(n), lists], names=["h", "n", "elements"])


def alike_fingerprints(entries: DataFrame, budget: int = 3) -> DataFrame:
    """Pairs (a, b) of entries (h, fp): all that share a fingerprint with its least entry, and the least entries of fingerprints
    that hamming_links names."""
    least = cut(entries.groupBy("fp").agg(F.min("h").alias("lead")), "leads")
    same = entries.join(least, "fp").where("h <> lead").select(F.least("h", "lead").alias("a"), F.greatest("h", "lead").alias("b"))
    near = cut(hamming_links(least.select("fp"), budget), "near")
    x, y = (least.select(F.col("fp").alias(c), F.col("lead").alias(f"h_{c}")) for c in "ab")
    apart = near.join(x, "a").join(y, "b").select(F.least("h_a", "h_b").alias("a"), F.greatest("h_a", "h_b").alias("b"))
    return cut(same.unionByName(apart).where("a <> b").distinct(), "alike")


@tidy
def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", width: int = WIDTH, pairs_up_to: int = 256, filter_bits: int = 27) -> DataFrame:
    """key, component_id (least key that links reach) for each row."""
    kind = docs.schema[key].dataType.simpleString()
    t = F.col(text).cast("string")
    rows = docs.select(F.col(key), F.xxhash64(t).alias("th"), t.alias("text"))
    placed = cut(rows.mapInArrow(lambda bs: _signed(bs, width), f"`{key}` {kind}, th long, h long, fp long, bands array<long>"), "signatures")
    members = buckets(placed.select(F.explode("bands").alias("key"), "h"))
    # one text for each entry that has a candidate, and its set
    alike = alike_fingerprints(placed.select("h", "fp").dropDuplicates(["h"]))
    ids = members.select("h").unionByName(alike.select(F.explode(F.array("a", "b")).alias("h")))
    ids = cut(ids.distinct(), "ids")
    wanted = cut(placed.groupBy("h").agg(F.min("th").alias("th")).join(ids, "h"), "wanted")
    texts = passing(rows.select("th", "text"), "th", wanted, "th", filter_bits).dropDuplicates(["th"]).join(wanted, "th")
    sets = cut(texts.select("h", "text").mapInArrow(lambda bs: _sets(bs, width), "h long, n int, elements array<long>"), "sets")
    by_bits = cut(ArraySets(sets).links(alike), "links")
    roots = similar_components(members, ArraySets(sets), pairs_up_to)
    # a root is a link of its nodes, so that both kinds of links join
    both = by_bits.unionByName(roots.select(F.col("node").alias("a"), F.col("root").alias("b")))
    roots = components(both).withColumnRenamed("node", "h")
    least = cut(placed.groupBy("h").agg(F.min(key).alias("least")), "least")
    rooted = cut(least.join(roots, "h", "left").select("h", "least", F.coalesce("root", "h").alias("root")), "rooted")
    of_root = cut(rooted.groupBy("root").agg(F.min("least").alias("component_id")), "roots")
    every = cut(rooted.join(of_root, "root").select("h", "component_id"), "components")
    return placed.select(key, "h").join(every, "h").select(key, "component_id")


def keep_one(docs: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """docs without the rows that are not the first of their component; its columns stay as they are.

    Of repeated rows with the id that stays, one stays. Rows without an id can't be told apart and stay.
    """
    found = near_duplicates(docs.select(key, text), key, text, **options)
    stay = cut(found.where(F.col(key) == F.col("component_id")).select(F.col(key).alias("stay")).distinct(), "stay")
    rows = docs.where(F.col(key).isNotNull()).select(F.col(key).alias("id"), F.struct(*docs.columns).alias("row"))
    # by a merge at every size: rows may be large, and so may the ids that stay; the same shuffle serves both steps
    one = rows.join(stay.hint("merge"), F.col("id") == F.col("stay"), "left_semi").dropDuplicates(["id"])
    return one.select("row.*").unionByName(docs.where(F.col(key).isNull()))
