"""Token counts: batch encoding in Arrow functions that return lengths only.

Texts are cut at ASCII white space, where no token of the vocabulary can lie across (checked on load: the
tokenizer's own split drops white space, and no added token holds any). The pieces of many texts form batches
of about equal bytes for the tokenizers library; a piece met before in the task is not encoded again. A text's
count is the sum over its pieces, so a very long text needs no more memory at a time than a batch. New ASCII
pieces are cut once more where the tokenizer's own pattern cuts them, so that "word", "Word" and "word." share
an encoding; all others go through the whole tokenizer.

Null text counts as empty: 0 bytes, 0 tokens. Empty tables give empty results. Extra columns are left out.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Fixed pattern: the tokenizer's own, for lower-case ASCII without white space.
PARTS = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-z]+|[0-9]|[^\sa-z0-9]+")
ASCII_SPACE = " \t\n\r\x0b\x0c"


class PieceCounter:
    """Lengths of pieces of text; encodes unseen pieces in batches of about batch_bytes, and forgets all
    when more than memo_pieces are known (they are then encoded again)."""

    def __init__(self, definition: str, batch_bytes: int = 1 << 18, memo_pieces: int = 1_000_000):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_str(definition)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.batch_bytes, self.memo_pieces, self.memo = batch_bytes, memo_pieces, {}
        # the bare merges, for pieces that the tokenizer's own pattern has cut already
        self.merges, self.parts = Tokenizer(self.tokenizer.model), {}
        self.cuts_are_safe = self._cuts_are_safe()
        self.parts_are_safe = self.cuts_are_safe and self._parts_are_safe()

    def _cuts_are_safe(self) -> bool:
        added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        if any(c in t for t in added for c in ASCII_SPACE) or any(
            t.lstrip or t.rstrip for t in self.tokenizer.get_added_tokens_decoder().values()
        ):
            return False
        probes = ["ab cd", "a \n b\tc", "x  1 2,\r\n'll go", "don't  stop. <|a|> b", " lead", "trail ", "é è\x0bß ñ"]
        return all(self.whole(p) == sum(self.whole(w) for w in split_ascii(p)) for p in probes)

    def _parts_are_safe(self) -> bool:
        """Whether lower case, the fixed pattern and the bare merges count ASCII words as the tokenizer does."""
        marks = "".join(map(chr, range(33, 127)))
        probes = ["don't", "IT'S", "a1b22c", "x-y", "'ll", "we'll.", "''s", "foo_bar", "#$%a", "'sa", "A.B,c!", "it're", "0", "zz'", marks]
        probes += [a + c + b for c in marks for a, b in (("ab", "cd"), ("", "x"), ("7", ""))]
        return all(sum(len(self.merges.encode(x).ids) for x in PARTS.findall(p.lower())) == self.whole(p) for p in probes if "<|" not in p)

    def whole(self, text: str) -> int:
        return len(self.tokenizer.encode(text, add_special_tokens=False).ids)

    def _learn(self, words: list[str]) -> None:
        if not self.parts_are_safe:
            self._encode(self.tokenizer, words, self.memo)
            return
        plain = [w for w in words if w.isascii() and w.isprintable() and "<|" not in w]
        self._encode(self.tokenizer, [w for w in words if not (w.isascii() and w.isprintable() and "<|" not in w)], self.memo)
        cut = [PARTS.findall(w.lower()) for w in plain]
        new = set()
        for parts in cut:
            new.update(parts)
        self._encode(self.merges, [p for p in new if p not in self.parts], self.parts)
        get = self.parts.__getitem__
        self.memo.update((w, sum(map(get, parts))) for w, parts in zip(plain, cut))

    def _encode(self, tokenizer, pieces: list[str], into: dict[str, int]) -> None:
        sizes = np.cumsum([len(p) for p in pieces])
        start = 0
        while start < len(pieces):
            base = sizes[start - 1] if start else 0
            end = max(start + 1, int(np.searchsorted(sizes, base + self.batch_bytes, side="right")))
            batch = pieces[start:end]
            found = tokenizer.encode_batch_fast(batch, add_special_tokens=False)
            into.update(zip(batch, map(len, found)))
            start = end

    def count(self, texts: list[str]) -> list[int]:
        if not self.cuts_are_safe:
            return [len(e) for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]
        if len(self.memo) + len(self.parts) > self.memo_pieces:
            self.memo.clear()
            self.parts.clear()
        split = [split_ascii(t) for t in texts]
        new = set()
        for words in split:
            new.update(words)
        self._learn([w for w in new if w not in self.memo])
        get = self.memo.__getitem__
        return [sum(map(get, words)) for words in split]


def split_ascii(text: str) -> list[str]:
    """Runs of text between ASCII white space only; str.split would also cut at other separators."""
    if text.isascii() and not any(c in text for c in "\x1c\x1d\x1e\x1f"):
        return text.split()
    return [w for w in text.translate(_TO_BLANK).split(" ") if w]


_TO_BLANK = {ord(c): " " for c in ASCII_SPACE}


def by_bytes(texts: list[str], limit: int) -> Iterator[tuple[int, int]]:
    """Ranges of texts of about limit characters each."""
    start = size = 0
    for i, t in enumerate(texts):
        size += len(t)
        if size >= limit:
            yield start, i + 1
            start, size = i + 1, 0
    if start < len(texts):
        yield start, len(texts)


def count_tokens(
    docs: DataFrame, tokenizer_path: str, limit: int = 2048, batch_bytes: int = 1 << 20, key: str = "doc_id", text: str = "text"
) -> DataFrame:
    """key, n_bytes, n_tokens, over_limit for each row of docs; the text itself does not come back."""

    with open(tokenizer_path) as f:
        definition = docs.sparkSession.sparkContext.broadcast(f.read())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = PieceCounter(definition.value)
        for b in batches:
            texts = pc.fill_null(b.column(1), "")
            n_bytes = pc.cast(pc.binary_length(texts), pa.int64())
            strings, counts = texts.to_pylist(), []
            for i, j in by_bytes(strings, batch_bytes):
                counts += counter.count(strings[i:j])
            n = pa.array(counts, pa.int64())
            yield pa.RecordBatch.from_arrays([b.column(0), n_bytes, n, pc.greater(n, limit)], names=[key, "n_bytes", "n_tokens", "over_limit"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key), F.col(text).cast("string").alias("text")).mapInArrow(
        run, f"`{key}` {kind}, n_bytes long, n_tokens long, over_limit boolean"
    )
