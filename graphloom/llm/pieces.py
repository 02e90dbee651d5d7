"""SentencePiece encoding and decoding on the tokenizers library.

The model file's protobuf is read here, field by field: pieces with scores and types, the kind of model (unigram or
merges), byte fallback and the normaliser's switches. From these a tokenizers pipeline is rebuilt: normaliser
(marker for blanks, dummy prefix), unigram scores or merges ranked by score, byte fallback and the decoder. Texts are
encoded in batches by the library's threads. No piece of such a vocabulary has the blank's marker after another
character (checked on load), so a text may be cut before runs of the marker; each different segment of a task is
encoded once. Every segment that is encoded is also encoded by the sentencepiece library and decoded again: a text
whose segments do not all agree is marked in `parity` or `round_trip`, nothing is hidden.

Null text: no tokens, parity and round trip hold (it decodes to empty text). Long texts are handled segment by
segment. Repeated rows give repeated results. Extra columns are left out by encode(), kept by add_pieces().
"""

from __future__ import annotations

import hashlib
import os
import re
import struct
from array import array
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import chain
from operator import ne

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

MARK = "▁"
#: Fixed values of the model format: kinds of pieces and of models.
NORMAL, UNKNOWN, CONTROL, USER_DEFINED, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
UNIGRAM, BPE = 1, 2


# ---- the model file -----------------------------------------------------------------------------


def _varint(b: bytes, at: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        byte = b[at]
        at += 1
        value |= (byte & 127) << shift
        if byte < 128:
            return value, at
        shift += 7


def _fields(b: bytes) -> Iterator[tuple[int, int | bytes]]:
    at = 0
    while at < len(b):
        head, at = _varint(b, at)
        kind = head & 7
        if kind == 0:
            value, at = _varint(b, at)
        elif kind == 2:
            size, at = _varint(b, at)
            value, at = b[at : at + size], at + size
        elif kind in (1, 5):
            size = 8 if kind == 1 else 4
            value, at = b[at : at + size], at + size
        else:
            raise ValueError(f"wire type {kind} in a model file")
        yield head >> 3, value


@dataclass
class ModelFile:
    pieces: list[tuple[str, float, int]] = field(default_factory=list)
    kind: int = UNIGRAM
    byte_fallback: bool = False
    add_dummy_prefix: bool = True
    remove_extra_blanks: bool = True
    escape_blanks: bool = True
    charsmap: bytes = b""

    @classmethod
    def parse(cls, raw: bytes) -> ModelFile:
        out = cls()
        for number, value in _fields(raw):
            if number == 1:
                piece, score, kind = "", 0.0, NORMAL
                for n, v in _fields(value):
                    if n == 1:
                        piece = v.decode()
                    elif n == 2:
                        score = struct.unpack("<f", v)[0]
                    elif n == 3:
                        kind = v
                out.pieces.append((piece, score, kind))
            elif number == 2:
                for n, v in _fields(value):
                    if n == 3:
                        out.kind = v
                    elif n == 35:
                        out.byte_fallback = bool(v)
            elif number == 3:
                for n, v in _fields(value):
                    if n == 2:
                        out.charsmap = v
                    elif n == 3:
                        out.add_dummy_prefix = bool(v)
                    elif n == 4:
                        out.remove_extra_blanks = bool(v)
                    elif n == 5:
                        out.escape_blanks = bool(v)
        return out

    def merges(self) -> list[tuple[str, str]]:
        """Pairs of pieces that make a piece, best score first."""
        rank = {p: i for i, (p, _, kind) in enumerate(self.pieces) if kind in (NORMAL, USER_DEFINED, UNUSED)}
        found = []
        for piece, score, kind in self.pieces:
            if kind == NORMAL:
                pairs = [(piece[:i], piece[i:]) for i in range(1, len(piece)) if piece[:i] in rank and piece[i:] in rank]
                found += [(-score, rank[piece], rank[a], rank[b], a, b) for a, b in pairs]
        return [x[4:] for x in sorted(found)]

    def cuts_are_safe(self) -> bool:
        return not any(re.search(f"[^{MARK}]{MARK}", p) for p, _, kind in self.pieces if kind not in (CONTROL, UNKNOWN))

    def enders(self) -> tuple[str, str]:
        """Characters that no piece has after a letter, and what else they follow in pieces: a text may also be cut before
        the former, but not after the latter."""
        pairs = {pair for p, _, kind in self.pieces if kind not in (CONTROL, UNKNOWN) for pair in zip(p, p[1:])}
        single = {p for p, _, kind in self.pieces if len(p) == 1 and p.isascii() and not p.isalnum() and kind == NORMAL}
        ends = single - {c for x, c in pairs if x.isalpha()}
        after = {x for x, c in pairs if c in ends and x not in ends and x != MARK}
        return "".join(sorted(ends)), "".join(sorted(after))


# ---- the rebuilt pipeline -----------------------------------------------------------------------


class Pieces:
    """Encoder and decoder of one model; `parity` also asks the sentencepiece library for every new segment."""

    def __init__(self, model: bytes, parity: bool = True, threads: int = 2, memo_segments: int = 250_000, batch: int = 2048):
        os.environ.setdefault("RAYON_NUM_THREADS", str(threads))  # the library's own threads, as many as an executor gives
        from tokenizers import Regex, Tokenizer, decoders, models, normalizers, pre_tokenizers

        self.file = f = ModelFile.parse(model)
        vocab = {p: i for i, (p, _, _) in enumerate(f.pieces)}
        unknown = next((i for i, x in enumerate(f.pieces) if x[2] == UNKNOWN), 0)
        if f.kind == BPE:
            core = models.BPE(vocab, f.merges(), unk_token=f.pieces[unknown][0], fuse_unk=True, byte_fallback=f.byte_fallback)
        elif f.kind == UNIGRAM:
            core = models.Unigram([(p, s) for p, s, _ in f.pieces], unknown, f.byte_fallback)
        else:
            raise ValueError(f"model kind {f.kind} has no counterpart")
        steps = [normalizers.Precompiled(f.charsmap)] if f.charsmap else []
        if f.remove_extra_blanks:
            steps += [normalizers.Replace(Regex(" {2,}"), " "), normalizers.Strip()]
        self.plain = Tokenizer(core)  # for segments that are normalised
        self.normalise_first = normalizers.Sequence(steps) if steps else None
        if f.add_dummy_prefix:
            steps = [*steps, normalizers.Prepend(MARK)]
        self.full = Tokenizer(core)
        self.full.normalizer = normalizers.Sequence([*steps, normalizers.Replace(" ", MARK)])
        if f.cuts_are_safe():
            self.full.pre_tokenizer = pre_tokenizers.Split(Regex(f"{MARK}+[^{MARK}]*|[^{MARK}]+"), "isolated")
        tail = [decoders.Strip(" ", 1, 0)] if f.add_dummy_prefix else []
        self.full.decoder = decoders.Sequence([decoders.Replace(MARK, " "), decoders.ByteFallback(), decoders.Fuse(), *tail])
        self.plain.decoder = decoders.Sequence([decoders.ByteFallback(), decoders.Fuse()])
        self.safe = f.cuts_are_safe()
        self.segment, self.carrier = re.compile("(?s).+"), None
        if self.safe:
            ends, after = f.enders()
            stop, rest = re.escape(ends + after), f"(?:[{re.escape(after)}][^ ]*)?" if after else ""
            body = f"[^ {stop}]*{rest}"
            self.segment = re.compile(f" +[{stop}]*{body}|[{stop}]+{body}|[^ {stop}]{body}" if stop else " +[^ ]*|[^ ]+")
            self.carrier = " a"  # stands before a segment that is cut from a word
        self.library = None
        if parity:
            import sentencepiece

            self.library = sentencepiece.SentencePieceProcessor(model_proto=model)
        self.calls = threads
        self.memo_segments, self.batch = memo_segments, batch
        self.number, self.ends, self.flat, self.unlike, self.lossy = {}, array("q", [0]), array("i"), set(), set()
        self.forget()

    def forget(self, keep: np.ndarray | None = None) -> None:
        """Starts anew, but for the segments whose numbers `keep` gives."""
        keep = np.empty(0, np.int64) if keep is None else keep
        known = list(self.number) if len(keep) else []  # in the order of their numbers
        old = np.array(self.ends, np.int64) if len(keep) else np.zeros(1, np.int64)
        n = old[keep + 1] - old[keep]
        where = np.arange(n.sum()) + np.repeat(old[keep] - (np.cumsum(n) - n), n)
        self.number: dict[str, int] = {known[i]: j for j, i in enumerate(keep.tolist())}
        renumbered = dict(zip(keep.tolist(), range(len(keep))))
        self.unlike = {renumbered[i] for i in self.unlike if i in renumbered}  # segments on which the libraries differ
        self.lossy = {renumbered[i] for i in self.lossy if i in renumbered}  # segments that do not decode to themselves
        # the ids of all known segments in a row, and where each ends; how often each was met
        self.flat = array("i", np.array(self.flat, np.int32)[where].tobytes())
        self.ends = array("q", np.r_[0, np.cumsum(n)].astype(np.int64).tobytes())
        self.met = np.zeros(len(keep), np.int64)

    def make_room(self) -> None:
        """Beyond memo_segments, what was met but once since the last time goes; if that is not half, all goes."""
        if len(self.number) > self.memo_segments:
            often = np.flatnonzero(self.met > 1)
            self.forget(often if 2 * len(often) <= self.memo_segments else None)

    def normalise(self, text: str) -> str:
        """The text with the dummy prefix; blanks stand for the markers."""
        if self.normalise_first is not None:
            text = self.normalise_first.normalize_str(text)
        if not text:
            return ""
        return (" " if self.file.add_dummy_prefix else "") + text.replace(MARK, " ")

    def segments(self, text: str) -> list[str]:
        return self.segment.findall(self.normalise(text))

    def learn(self, segments: list[str]) -> None:
        """Encodes new segments, many in one call of the library as the words of a text, and checks them."""
        for start in range(0, len(segments), self.batch):
            part = segments[start : start + self.batch]
            words = [x.replace(" ", MARK) for x in part]
            step = -(-len(part) // self.calls)
            ids, sizes = [], []
            for e in self.plain.encode_batch([words[i : i + step] for i in range(0, len(part), step)], is_pretokenized=True, add_special_tokens=False):
                ids += e.ids
                sizes.append(np.bincount(np.array(e.word_ids, np.int64), minlength=min(step, len(part) - step * len(sizes))))
            first, n = len(self.ends) - 1, np.concatenate(sizes)
            ends = np.r_[0, np.cumsum(n)].tolist()
            self.number.update(zip(part, range(first, first + len(part))))
            self.flat.extend(ids)
            last = self.ends[-1]
            self.ends.extend([last + x for x in ends[1:]])
            # one text of all segments first; only if it shows a difference is each looked at
            if self.plain.decode(ids, skip_special_tokens=False) != "".join(words):
                back = self.plain.decode_batch([ids[i:j] for i, j in zip(ends[:-1], ends[1:])], skip_special_tokens=False)
                self.lossy.update(first + i for i, other in enumerate(map(ne, back, words)) if other)
            if self.library is not None:
                self.unlike.update(first + i for i in self._differing(part, ids, ends))

    def _differing(self, part: list[str], ids: list[int], ends: np.ndarray) -> list[int]:
        """The segments that the sentencepiece library encodes otherwise, asked within one text at first."""
        prefix = self.file.add_dummy_prefix
        if not (prefix and self.safe):
            # a segment that begins with a blank is what the dummy prefix makes of its rest
            ask = [i for i, s in enumerate(part) if s.startswith(" ") == prefix and s != " "]
            want = self.library.encode([part[i][int(prefix) :] for i in ask], num_threads=1)
            return [i for i, x in zip(ask, want) if x != ids[ends[i] : ends[i + 1]]]
        # blanks alone are no text; what does not begin with one follows a carrier
        ask = [i for i, s in enumerate(part) if s.strip(" ")]
        held = [part[i] if part[i][0] == " " else self.carrier + part[i] for i in ask]
        before = self.plain.encode(self.carrier.replace(" ", MARK), add_special_tokens=False).ids
        mine = [ids[ends[i] : ends[i + 1]] if part[i][0] == " " else before + ids[ends[i] : ends[i + 1]] for i in ask]
        if self.library.encode("".join(held)[1:], num_threads=1) == list(chain.from_iterable(mine)):
            return []
        want = self.library.encode([s[1:] for s in held], num_threads=1)
        return [i for i, x, y in zip(ask, want, mine) if x != y]

    def encode(self, texts: list[str]) -> tuple[pa.Array, list[bool], list[bool]]:
        """Ids of each text as a list array, and whether the libraries agree and the text decodes to itself."""
        self.make_room()
        split = [self.segments(t) for t in texts]
        self.learn(list(set(chain.from_iterable(split)).difference(self.number)))
        sizes = np.array([len(x) for x in split], np.int64)
        at = np.fromiter(map(self.number.__getitem__, chain.from_iterable(split)), np.int64, int(sizes.sum()))
        met = np.bincount(at, minlength=len(self.number))
        met[: len(self.met)] += self.met
        self.met = met
        known = np.array(self.ends, np.int64)
        begin, n = known[at], known[at + 1] - known[at]
        where = np.arange(n.sum()) + np.repeat(begin - (np.cumsum(n) - n), n)
        ends = np.r_[0, np.cumsum(sizes)]
        offsets = np.r_[0, np.cumsum(n)][ends]
        ids = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(np.array(self.flat, np.int32)[where], pa.int32()))

        def free_of(bad: set[int]) -> list[bool]:
            if not bad:
                return [True] * len(texts)
            hit = np.r_[0, np.cumsum(np.isin(at, list(bad)))]
            return (hit[ends[1:]] == hit[ends[:-1]]).tolist()

        clean = self.normalise_first is None
        round_trip = [ok and (clean or self.normalise(t) == " " + t) and MARK not in t for ok, t in zip(free_of(self.lossy), texts)]
        return ids, free_of(self.unlike), round_trip

    def decode(self, ids: list[list[int]]) -> list[str]:
        return self.full.decode_batch(ids, skip_special_tokens=False)


# ---- DataFrames ---------------------------------------------------------------------------------


def _shipped(spark: SparkSession, path: str):
    """The model file, read once on the driver and sent to every executor."""
    with open(path, "rb") as f:
        return spark.sparkContext.broadcast(f.read())


def _batches(sizes: np.ndarray, limit: int) -> Iterator[tuple[int, int]]:
    """Runs of texts whose sizes come to the limit."""
    start = size = 0
    for i, n in enumerate(sizes.tolist()):
        size += n
        if size >= limit:
            yield start, i + 1
            start, size = i + 1, 0
    if start < len(sizes):
        yield start, len(sizes)


_of_worker: dict[bytes, Pieces] = {}


def _pieces(model: bytes) -> Pieces:
    """One encoder for each Python worker: later tasks take over what it knows, which `memo_segments` bounds."""
    key = hashlib.sha1(model).digest()
    if key not in _of_worker:
        _of_worker.clear()
        _of_worker[key] = Pieces(model)
    return _of_worker[key]


def _encoder(model, batch_bytes: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = _pieces(model.value)
        for b in batches:
            column = b.column(b.num_columns - 1)
            rest = b.select(list(range(b.num_columns - 1)))
            for i, j in _batches(pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False), batch_bytes):
                ids, parity, back = pieces.encode([t or "" for t in column.slice(i, j - i).to_pylist()])
                out = rest.slice(i, j - i)
                for name, x in (("ids", ids), ("n_tokens", pc.list_value_length(ids).cast(pa.int64())), ("parity", pa.array(parity)), ("round_trip", pa.array(back))):
                    out = out.append_column(name, x)
                yield out

    return run


def encode(docs: DataFrame, model_path: str, key: str = "doc_id", text: str = "text", keep: list[str] | None = None, batch_bytes: int = 1 << 18) -> DataFrame:
    """The columns `keep` (by default the key), ids, n_tokens, parity, round_trip for each row."""
    kept = keep or [key]
    kinds = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in kept)
    rows = docs.select(*kept, F.col(text).cast("string").alias("_".join(["text", *kept])))  # the last column, by a name that none has
    return rows.mapInArrow(_encoder(_shipped(docs.sparkSession, model_path), batch_bytes), f"{kinds}, ids array<int>, n_tokens long, parity boolean, round_trip boolean")


def decode(encoded: DataFrame, model_path: str, key: str = "doc_id", ids: str = "ids") -> DataFrame:
    """key, text for each row with token ids; null ids give empty text."""
    kind = encoded.schema[key].dataType.simpleString()
    model = _shipped(encoded.sparkSession, model_path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = Pieces(model.value, parity=False)
        for b in batches:
            texts = pieces.decode([x or [] for x in b.column("ids").to_pylist()])
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(texts, pa.string())], names=[key, "text"])

    return encoded.select(F.col(key), F.col(ids).alias("ids")).mapInArrow(run, f"`{key}` {kind}, text string")


def add_pieces(docs: DataFrame, model_path: str, text: str = "text") -> DataFrame:
    """docs with ids, n_tokens, parity and round_trip beside its columns (whose clashing names go)."""
    mine = {"ids", "n_tokens", "parity", "round_trip"}
    return encode(docs, model_path, text=text, keep=[c for c in docs.columns if c not in mine])
