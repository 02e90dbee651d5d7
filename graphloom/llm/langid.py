"""Language identification by error-correcting output codes.

Every language gets a codeword of bits; for each bit one binary classifier over hashed character trigrams (bytes of
the lower-case text, all but letters as blanks) tells the languages with a one from those with a zero. All
classifiers come from one table of trigram counts by language, summed over all training texts. A text's margin for
a bit is its mean log odds, centred and scaled on a bounded sample of training texts (`calibration_rows`). Decoding
takes the codeword of least loss, each bit weighted by how well it separated that sample; a text is flagged as
ambiguous where the runner-up is nearly as good or its bits are far from every codeword.

Null text, and text without a letter: `und`, score 0, not ambiguous. No training text: `und` for all. One language: that
one, score 1. Repeated rows are judged alike; rows without a language teach nothing. Extra columns are left out.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut

_LETTER = re.compile(r"[^\W\d_]")
_BLANKS = bytes(b if b >= 128 or chr(b).isalpha() else 32 for b in range(256))


def trigrams(text: str, bits: int) -> np.ndarray:
    """Hashes under 2 ** bits of the trigrams of bytes of the whole text."""
    b = b" " + b" ".join(text.lower().encode("utf-8", "replace").translate(_BLANKS).split()) + b" "
    x = np.frombuffer(b, np.uint8).astype(np.uint32)
    if len(x) < 3:
        return np.empty(0, np.int64)
    key = (x[:-2] << np.uint32(16)) | (x[1:-1] << np.uint32(8)) | x[2:]
    return ((key * np.uint32(2654435761)) >> np.uint32(32 - bits)).astype(np.int64)


def codewords(languages: int, seed: int = 3) -> np.ndarray:
    """A row of -1 and 1 for each language: all splits for up to 6 languages, else the best of random codes."""
    if languages < 2:
        return np.empty((languages, 0))
    if languages <= 6:
        rest = range(1, languages)
        splits = [c for n in range(1, languages) for c in combinations(rest, n)]
        return np.array([[1 if i in s else -1 for s in splits] for i in range(languages)])
    rng, width = np.random.default_rng(seed), int(np.ceil(10 * np.log2(languages)))
    best, apart = None, -1
    for _ in range(200):
        m = rng.choice([-1, 1], (languages, width))
        d = (width - m @ m.T) // 2 + np.eye(languages, dtype=int) * width
        split = np.abs(m.sum(0)) < languages
        if split.all() and d.min() > apart:
            best, apart = m, d.min()
    return best


@dataclass
class Model:
    languages: list[str]
    code: np.ndarray  # languages x bits
    weights: np.ndarray  # hashes x bits
    bits: int
    centre: np.ndarray
    scale: np.ndarray
    trust: np.ndarray

    def margins(self, texts: list[str]) -> np.ndarray:
        out = np.zeros((len(texts), self.weights.shape[1]), np.float64)
        for i, t in enumerate(texts):
            h = trigrams(t, self.bits)
            if len(h):
                # sums in pieces, so that a very long text needs no large array
                out[i] = sum(self.weights[h[a : a + 65536]].sum(0, dtype=np.float64) for a in range(0, len(h), 65536)) / len(h)
        return out

    def decode(self, margins: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Best language's number, its share of the weight, and whether the text is ambiguous."""
        z = np.clip((margins - self.centre) / self.scale, -30, 30)
        loss = (np.logaddexp(0, -2 * z[:, None] * self.code[None]) * self.trust).sum(2)
        p = np.exp(loss.min(1)[:, None] - loss)
        p /= p.sum(1)[:, None]
        best = loss.argmin(1)
        wrong = (np.sign(z) != self.code[best]).sum(1)
        radius = _radius(self.code)
        top = np.sort(p, 1)
        return best, top[:, -1], (top[:, -1] - top[:, -2] < 0.2) | (wrong > radius)


def _radius(code: np.ndarray) -> int:
    """The number of wrong bits that a nearest codeword repairs for sure."""
    d = (code.shape[1] - code @ code.T) // 2
    np.fill_diagonal(d, code.shape[1])
    return int((d.min() - 1) // 2)


def _counts(bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for b in batches:
            for lang, text in zip(b.column("lang").to_pylist(), b.column("text").to_pylist()):
                have = sums.setdefault(lang, np.zeros(1 << bits, np.int64))
                have += np.bincount(trigrams(text, bits), minlength=1 << bits)
        for lang, n in sums.items():
            at = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(at)), pa.array(at), pa.array(n[at])], names=["lang", "h", "n"])

    return run


def fit(train: DataFrame, bits: int = 14, calibration_rows: int = 2000, alpha: float = 0.5) -> Model | None:
    """From rows (h: a hash of the row, text, lang), all of them known; lang values come from the data."""
    sums = train.select("text", "lang").mapInArrow(_counts(bits), "lang string, h long, n long").groupBy("lang", "h").agg(F.sum("n").alias("n"))
    # at most 2 ** bits numbers for each language
    rows = sums.groupBy("lang").agg(F.collect_list("h").alias("h"), F.collect_list("n").alias("n")).orderBy("lang").collect()
    if not rows:
        return None
    languages = [r["lang"] for r in rows]
    counts = np.full((len(rows), 1 << bits), alpha)
    for c, r in zip(counts, rows):
        c[np.array(r["h"])] += np.array(r["n"], np.float64)
    share = counts / counts.sum(1, keepdims=True)
    code = codewords(len(languages))
    weights = np.stack([np.log(share[b > 0].mean(0)) - np.log(share[b < 0].mean(0)) for b in code.T], 1) if code.shape[1] else np.empty((1 << bits, 0))
    model = Model(languages, code, weights.astype(np.float32), bits, np.zeros(code.shape[1]), np.ones(code.shape[1]), np.ones(code.shape[1]))
    if not code.shape[1]:
        return model
    total = train.count()
    share_of = min(1.0, calibration_rows / max(total, 1))
    part = train.where(F.pmod("h", F.lit(1 << 20)) < int(share_of * (1 << 20)) + 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            m = model.margins(b.column("text").to_pylist())
            yield pa.RecordBatch.from_arrays([b.column("lang"), pa.array(list(m), pa.list_(pa.float64()))], names=["lang", "m"])

    sample = part.select("lang", "text").mapInArrow(run, "lang string, m array<double>").limit(4 * calibration_rows).collect()
    m, at = np.array([r["m"] for r in sample]), np.array([languages.index(r["lang"]) for r in sample], int)
    for b in range(code.shape[1]):
        one, zero = (m[code[at, b] == s, b] if len(m) else m for s in (1, -1))
        if len(one) > 1 and len(zero) > 1:
            model.centre[b] = (np.median(one) + np.median(zero)) / 2
            model.scale[b] = max((np.median(one) - np.median(zero)) / 2, 1e-6)
            wrong = ((one < model.centre[b]).sum() + (zero > model.centre[b]).sum() + 1) / (len(one) + len(zero) + 2)
            model.trust[b] = max(0.05, np.log((1 - wrong) / wrong))
    model.trust /= model.trust.mean()
    return model


def held_out(key: Column) -> Column:
    """Rows that never teach: crc32 of the id as text leaves 2 by 4."""
    return F.coalesce(F.pmod(F.crc32(key.cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def predict(docs: DataFrame, model: Model | None, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, held_out, lang_pred, score, ambiguous for each row."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = [t or "" for t in b.column("text").to_pylist()]
            lettered = np.array([_LETTER.search(t) is not None for t in texts], bool)
            lang, score, unsure = np.full(len(texts), "und", object), np.zeros(len(texts)), np.zeros(len(texts), bool)
            if model is not None and len(model.languages) == 1:
                lang[lettered], score[lettered] = model.languages[0], 1.0
            elif model is not None and lettered.any():
                best, p, vague = model.decode(model.margins([t for t, x in zip(texts, lettered) if x]))
                lang[lettered], score[lettered], unsure[lettered] = np.array(model.languages, object)[best], p, vague
            yield pa.RecordBatch.from_arrays(
                [b.column(0), b.column("held_out"), pa.array(list(lang), pa.string()), pa.array(score), pa.array(unsure)],
                names=[key, "held_out", "lang_pred", "score", "ambiguous"],
            )

    rows = docs.select(F.col(key), held_out(F.col(key)).alias("held_out"), F.col(text).cast("string").alias("text"))
    return rows.mapInArrow(run, f"`{key}` {kind}, held_out boolean, lang_pred string, score double, ambiguous boolean")


def identify(docs: DataFrame, key: str = "doc_id", text: str = "text", lang: str = "lang", **options) -> DataFrame:
    """Fit on the rows that are not held out and have a language, and predict every row."""
    known = docs.where(~held_out(F.col(key)) & F.col(lang).isNotNull() & F.col(text).isNotNull())
    train = known.select(F.xxhash64(key).alias("h"), F.col(text).cast("string").alias("text"), F.col(lang).cast("string").alias("lang"))
    return predict(docs, fit(train, **options), key, text)
