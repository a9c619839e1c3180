"""Token counts of whole texts, huge ones through overlapping chunks that are spliced at proven stable boundaries.

Chunks overlap and are encoded on their own, with offsets. The pre-tokenizer scans left to right and decides each piece from
what follows the last boundary and one character beyond, so two scans that share a boundary agree on everything after it,
as long as neither looks past its chunk's end. A splice point is therefore a boundary that both chunks have, from which they
agree on every boundary up to a guard before the left chunk's end. Where there is none (one endless run of letters), the left
chunk is widened until there is, or until the document ends.

Nulls count as empty, an empty text has 0 tokens, an empty table gives no rows; extra columns are ignored; equal rows give
equal results.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import clean_columns, process_cache, quiet_tokenizers, released

CHUNK, OVERLAP, GUARD = 1 << 16, 1 << 9, 40


def tokenizer(path: str):
    """The library's tokenizer of a .json file or the processor of a .model file, once per process."""
    cache = process_cache()
    if path not in cache:
        quiet_tokenizers()
        if path.endswith(".json"):
            from tokenizers import Tokenizer

            cache[path] = Tokenizer.from_file(path)
        else:
            import sentencepiece

            cache[path] = sentencepiece.SentencePieceProcessor(model_file=path)
    return cache[path]


class Chunk:
    """One encoded stretch text[start:end] with the starts of its pre-tokens and of its tokens, as places in the text."""

    def __init__(self, tok, text: str, start: int, end: int):
        self.start, self.end = start, end
        code = tok.encode(text[start:end], add_special_tokens=False)
        self.ids = code.ids
        self.at = [start + a for a, _ in code.offsets]
        words, last = code.word_ids, object()
        self.bounds = set()
        for place, word in zip(self.at, words, strict=True):
            if word != last:
                self.bounds.add(place)
                last = word


def splice_point(left: Chunk, right: Chunk, guard: int) -> int | None:
    """The first boundary of both from which on they agree, a guard away from either edge."""
    low, high = right.start + guard, left.end - guard
    mine = {p for p in left.bounds if low <= p <= high}
    other = {p for p in right.bounds if low <= p <= high}
    agreed = sorted(mine & other)
    differ = mine ^ other
    last_bad = max(differ, default=-1)
    return next((p for p in agreed if p > last_bad), None)


def encode_chunked(tok, text: str, chunk: int = CHUNK, overlap: int = OVERLAP, guard: int = GUARD) -> Iterator[list[int]]:
    """Token ids of a text in consecutive lists, equal to encoding it whole; only two chunks are held at a time."""
    n, begin = len(text), 0
    left = Chunk(tok, text, 0, min(n, chunk))
    while left.end < n:
        width, point = overlap, None
        while point is None:
            start = max(begin, left.end - width)
            right = Chunk(tok, text, start, min(n, left.end + max(chunk, left.end - start)))
            point = splice_point(left, right, guard)
            point = None if point is not None and point <= begin else point
            if point is None and start == begin:
                left = right  # it starts at a proven place and reaches further: the left chunk, widened
                break
            width *= 2
        if point is not None:
            yield [i for i, p in zip(left.ids, left.at, strict=True) if begin <= p < point]
            begin, left = point, right
    yield [i for i, p in zip(left.ids, left.at, strict=True) if p >= begin]


def count_texts(tok, texts: list[str], chunk: int = CHUNK) -> list[int]:
    """Tokens of each text; the short ones go to the library in one call."""
    if not hasattr(tok, "encode_batch_fast"):  # sentencepiece normalises over the whole text, so no chunk border is proven
        return [len(x) for x in tok.encode(texts, num_threads=1)]
    out = [-1] * len(texts)
    short = [i for i, t in enumerate(texts) if len(t) <= chunk]
    codes = tok.encode_batch_fast([texts[i] for i in short], add_special_tokens=False)
    for i, code in zip(short, codes, strict=True):
        out[i] = len(code)
    return [sum(map(len, encode_chunked(tok, t, chunk))) if c < 0 else c for t, c in zip(texts, out, strict=True)]


def slices(texts: list[str], most: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Ranges of texts of about so many characters together: bounds what is held encoded at once."""
    start = size = 0
    for i, t in enumerate(texts):
        if size and size + len(t) > most:
            yield start, i
            start, size = i, 0
        size += len(t)
    if start < len(texts):
        yield start, len(texts)


def token_counts(docs: DataFrame, path: str, limit: int = 1024, chunk: int = CHUNK) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit of every row of docs (doc_id, text): one narrow pass, no shuffle."""

    def run(batches):
        tok = tokenizer(path)
        for batch in batches:
            texts = batch.column(2).to_pylist()
            counts = [c for a, b in slices(texts) for c in count_texts(tok, texts[a:b], chunk)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(counts, pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

    text = F.coalesce("text", F.lit(""))
    rows = clean_columns(docs, "doc_id", "text").select("doc_id", F.octet_length(text).cast("long").alias("n_bytes"), text.alias("text"))
    return rows.mapInArrow(released(run), "doc_id long, n_bytes long, n_tokens long").withColumn("over_limit", F.col("n_tokens") > limit)
