"""Best-fit packing of tokenised documents from a histogram of lengths.

A piece's length is all that packing needs, so the plan is made over counts: at most as many lengths as a sequence has tokens.
Best-fit decreasing over counts keeps groups of equally full sequences; each length adds at most three groups, so the plan has
at most three entries a length, however many documents there are. Pieces then take the planned slots by joining on
their rank within their length. Ranks come from counts by (bucket, length) and a window within each, never from one task
for a whole length.

Nulls count as empty and make a piece of the end token alone; equal rows get a slot each; an empty table gives no rows.
"""

from __future__ import annotations

import base64
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import Scratch, clean_columns, released
from .op6_token_counts import encode_chunked, slices, tokenizer

CAPACITY, END = 2048, 0


class Encoder:
    """Token ids as the .json tokenizer gives them.

    The same vocabulary as .tiktoken ranks (fast_path) encodes several times faster with equal ids wherever both libraries
    split alike. Characters on which their Unicode tables may differ, and the special string, go to the .json tokenizer."""

    def __init__(self, path: str, fast_path: str | None = None, pattern: str | None = None):
        self.path, self.fast, self.odd = path, None, None
        if fast_path:
            import json
            import re

            import tiktoken

            with open(fast_path, "rb") as lines:
                ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
            self.fast = tiktoken.Encoding("packing", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
            with open(path, encoding="utf-8") as f:
                special = "|".join(re.escape(x["content"]) for x in json.load(f)["added_tokens"])
            self.odd = re.compile(rf"[^\x00-\x1b\x20-\x84\x86-\u02af\u0391-\u03a1\u0410-\u044f\u2010-\u2027]|{special}")

    def __call__(self, text: str) -> np.ndarray:
        if self.fast and not self.odd.search(text):
            return self.fast.encode_to_numpy(text, disallowed_special=()).astype("<u4", copy=False)
        ids = [i for part in encode_chunked(tokenizer(self.path), text) for i in part]
        return np.array(ids, "<u4")


def cut_lengths(n: int, capacity: int) -> list[int]:
    """Lengths of the pieces of n tokens: whole sequences but for the first, which takes the rest."""
    return ([n % capacity] if n % capacity else []) + [capacity] * (n // capacity)


PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def token_pieces(docs: DataFrame, paths: tuple, capacity: int = CAPACITY, end: int = END, keep_ids: bool = False) -> DataFrame:
    """The pieces of each row of docs (doc_id, text), end token included; keep_ids adds the ids (array<int>)."""

    def run(batches):
        encode = Encoder(*paths)
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for a, b in slices(texts, 1 << 21):
                cols: list[list] = [[], [], [], [], []]
                kept = []
                for doc_id, text in zip(ids[a:b], texts[a:b], strict=True):
                    tokens = np.append(encode(text), np.uint32(end)).astype("<u4")
                    start = 0
                    for k, n in enumerate(cut_lengths(len(tokens), capacity)):
                        part = tokens[start : start + n]
                        for col, value in zip(cols, (doc_id, k, start, n, zlib.crc32(part.tobytes())), strict=True):
                            col.append(value)
                        if keep_ids:
                            kept.append(part.astype(np.int32))
                        start += n
                arrays = [pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)]
                if keep_ids:
                    arrays.append(pa.array(kept, pa.list_(pa.int32())))
                yield pa.RecordBatch.from_arrays(arrays, names)

    schema = PIECES + (", ids array<int>" if keep_ids else "")
    names = [x.split()[0] for x in schema.split(", ")]
    rows = clean_columns(docs, "doc_id", "text").select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    return rows.mapInArrow(released(run), schema)


def plan_slots(histogram: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int, int]]:
    """(length, first rank, count, first sequence, items a sequence, place of the first): best fit over counts, longest first.

    Ranks first..first+count-1 of a length go to consecutive sequences, so many in each, side by side."""
    room: dict[int, list[tuple[int, int]]] = {}  # what is left in a sequence -> ranges (first sequence, number)
    plan, opened = [], 0
    for length in sorted(histogram, reverse=True):
        left, rank = histogram[length], 0
        while left:
            free = min((r for r in room if r >= length), default=None)
            if free is None:
                free = capacity
                first, number = opened, -(-left // (capacity // length))
                opened += number
            else:
                first, number = room[free].pop()
                if not room[free]:
                    del room[free]
            each = free // length
            full = min(number, left // each)
            rest = left - full * each if full < number else 0  # fewer than each: they share one more sequence
            place = capacity - free
            for start, count, items in ((first, full, each), (first + full, 1 if rest else 0, rest)):
                if count:
                    plan.append((length, rank, count * items, start, items, place))
                    rank += count * items
                    left -= count * items
                    if free - items * length:
                        room.setdefault(free - items * length, []).append((start, count))
            used = full + (1 if rest else 0)
            if used < number:
                room.setdefault(free, []).append((first + used, number - used))
    return plan


PLAN = T.StructType([T.StructField(n, T.LongType()) for n in ("length", "first_rank", "n", "first_seq", "each", "place")])


def pack(pieces: DataFrame, scratch: Scratch, capacity: int = CAPACITY, buckets: int = 0) -> DataFrame:
    """pieces (doc_id, piece, length, ...) with sequence_id and offset."""
    spark = pieces.sparkSession
    buckets = buckets or 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    keyed = pieces.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(buckets)))
    counts = scratch.save(keyed.groupBy("length", "bucket").agg(F.count("*").alias("c")), "counts")
    histogram = {int(r.length): int(r.c) for r in counts.groupBy("length").agg(F.sum("c").alias("c")).collect()}  # <= capacity rows
    plan = spark.createDataFrame(plan_slots(histogram, capacity), PLAN)
    before = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select("length", "bucket", F.coalesce(F.sum("c").over(before), F.lit(0)).alias("base"))
    own = Window.partitionBy("length", "bucket").orderBy("doc_id", "piece")
    ranked = keyed.withColumn("r", F.row_number().over(own) - 1).join(base, ["length", "bucket"])
    ranked = ranked.withColumn("rank", F.col("r") + F.col("base")).drop("r", "base", "bucket")
    # The plan has at most three rows a length and so a proven bound.
    p = F.broadcast(plan)
    inside = (ranked["length"] == p["length"]) & (ranked["rank"] >= p["first_rank"]) & (ranked["rank"] < p["first_rank"] + p["n"])
    nth = ranked["rank"] - p["first_rank"]
    slot = (p["first_seq"] + F.floor(nth / p["each"])).cast("long")
    return ranked.join(p, inside).select(*[ranked[c] for c in pieces.columns], slot.alias("sequence_id"), (p["place"] + nth % p["each"] * p["length"]).cast("long").alias("offset"))


def pack_documents(docs: DataFrame, paths: tuple, capacity: int = CAPACITY, end: int = END) -> DataFrame:
    """Pieces of all documents with their places; the tokens are made once and only numbers are kept."""
    scratch = Scratch(docs.sparkSession, "packing")
    return pack(scratch.save(token_pieces(docs, paths, capacity, end), "pieces"), scratch, capacity)
