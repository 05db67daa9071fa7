"""Token counts of whole texts with a public tokenizer, by overlapping chunks.

A text is cut in chunks; each is encoded with a margin on either side, with offsets. A splice point is a
place where the pre-tokenizer must break whatever stands around it: a single space between two characters
that are letters, digits or printable ASCII (special tokens hold no space). Both chunks that see the place
must have a token starting exactly there; then tokens before it count with the left chunk and tokens after
it with the right one. Where a margin holds no such place, or the two encodings do not agree on it, the
margin is doubled, in the end to the whole text. A text that is one chunk has nothing to splice; such texts
are encoded several at a time.
"""

from __future__ import annotations

import os
import re
from bisect import bisect_left
from collections.abc import Callable
from functools import cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import arrow_pass

VOCABULARY = "byte_bpe_50k.json"
#: Characters of a chunk and of the first margin, and texts of one chunk that are encoded together.
CHUNK, MARGIN, TOGETHER = 1 << 13, 1 << 8, 64
LIMIT = 1024
STABLE = re.compile(r"(?<=[\w!-~]) (?=[\w!-~])")


def vocabulary_path(name: str = VOCABULARY) -> str:
    from vecstat import _tokenizer_assets

    return _tokenizer_assets.path(name)


@cache
def tokenizer(path: str):
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has a core
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    t.no_truncation()
    t.no_padding()
    return t


def offsets_by(path: str) -> Callable[[str], list[tuple[int, int]]]:
    return lambda text: tokenizer(path).encode(text, add_special_tokens=False).offsets


Offsets = list[tuple[int, int]]


class Encoding:
    """The tokens of text[lo:hi], by their places in the text."""

    def __init__(self, text: str, lo: int, hi: int, offsets: Callable[[str], Offsets]):
        self.lo, self.own = lo, offsets(text[lo:hi])

    def before(self, place: int) -> int:
        """How many tokens start before the place."""
        return bisect_left(self.own, place - self.lo, key=lambda o: o[0])

    def breaks(self, lo: int, hi: int) -> set[int]:
        """The places in [lo, hi) where a token ends and the next one starts. Offsets leave out a token's
        leading space, so a start may lie one further."""
        near = self.own[max(0, self.before(lo - 1) - 1) : self.before(hi + 2)]
        begins = {self.lo + s for s, _ in near}
        return {p for _, e in near if (p := self.lo + e) in begins or p + 1 in begins}


def splice_point(text: str, lo: int, hi: int, left: Encoding, right: Encoding) -> int | None:
    """The first stable place in [lo, hi) where either encoding has a break."""
    both = left.breaks(lo, hi) & right.breaks(lo, hi)
    return next((m.start() for m in STABLE.finditer(text, lo, hi + 1) if m.start() < hi and m.start() in both), None)


def count_chunked(text: str, offsets: Callable[[str], Offsets], chunk: int = CHUNK, margin: int = MARGIN) -> int:
    """The number of tokens of the text, equal to that of one encoding of the whole."""
    n = len(text)
    if n <= chunk + 2 * margin:
        return len(offsets(text))
    total, begin, at = 0, 0, chunk  # tokens before `begin` are counted; `left` is right from there on
    left_end = chunk + margin
    left = Encoding(text, 0, left_end, offsets)
    while left_end < n:
        width = margin
        while True:
            right_end = min(n, at + chunk + width)
            right = Encoding(text, max(begin, at - width), right_end, offsets)
            cut = splice_point(text, at, min(left_end, at + width), left, right)
            if cut is not None:
                break
            width *= 2
            left_end = min(n, at + width)
            left = Encoding(text, begin, left_end, offsets)
            if left_end == n:
                return total + len(left.own) - left.before(begin)
        total += left.before(cut) - left.before(begin)
        begin, left, left_end, at = cut, right, right_end, max(at + chunk, cut + 1)
    return total + len(left.own) - left.before(begin)


def count_all(texts: list[str], path: str, chunk: int = CHUNK, margin: int = MARGIN) -> list[int]:
    """The number of tokens of each text."""
    out = [0] * len(texts)
    single = []
    for i, text in enumerate(texts):
        if len(text) > chunk + 2 * margin:
            out[i] = count_chunked(text, offsets_by(path), chunk, margin)
        elif text:
            single.append(i)
    for k in range(0, len(single), TOGETHER):
        some = single[k : k + TOGETHER]
        for i, e in zip(some, tokenizer(path).encode_batch_fast([texts[i] for i in some], add_special_tokens=False), strict=True):
            out[i] = len(e)
    return out


def token_counts(docs: DataFrame, path: str | None = None, chunk: int = CHUNK, margin: int = MARGIN) -> DataFrame:
    """docs with `n_bytes` (UTF-8) and `n_tokens`, a row for each row of docs. Null counts as an empty text,
    which has no token; rows that repeat are counted each; an empty table gives an empty one. Columns of
    these names are replaced; other columns, whatever their names, pass."""
    path = path or vocabulary_path()
    frame = docs.drop("n_bytes", "n_tokens")
    at = frame.columns.index("text")
    schema = T.StructType([*frame.schema.fields, T.StructField("n_bytes", T.LongType()), T.StructField("n_tokens", T.LongType())])
    names = schema.fieldNames()

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = [t or "" for t in batch.column(at).to_pylist()]
        counts = count_all(texts, path, chunk, margin)
        lengths = [len(t.encode("utf-8", "surrogatepass")) for t in texts]
        return pa.RecordBatch.from_arrays([*batch.columns, pa.array(lengths, pa.int64()), pa.array(counts, pa.int64())], names)

    return arrow_pass(frame, run, schema)
