"""Refinement of a hypothesis in the sequential order: one corpus a task, one edit at a time; `bulk` spreads a corpus over many."""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import mdl, tokens
from .bulk import priced, split_candidates
from .kernel import Kernel, ranked, seeded, sorted_paths

#: Characters of the largest corpus that one task may refine, if somebody wants to be told: more is then an error that names the other mode. None: any size.
EXACT_MAX_CHARS: int | None = None
#: Characters whose scores are ranked at a time.
PART_CHARS = 1 << 20
STAGES = ("initial", "local", "cleanup")


def refine_exact(segmented: DataFrame, stages: tuple = ("local", "cleanup"), path: str = "entropy", seed: int = 1, objective: str = "code", max_rounds: int | None = None, keys: tuple = ()) -> DataFrame:
    """Segmented sequences with scores, refined; one row for each sequence and finished stage: ..., stage, cuts, dl, millis, rounds, evaluations.

    One group is one corpus (and further keys). path: entropy or random (the search path of the local stage). Rounds go on until nothing changes;
    max_rounds bounds them if given."""
    by = ["corpus", *keys]
    largest = EXACT_MAX_CHARS and segmented.groupBy(*by).agg(F.sum(F.length("text")).alias("n")).agg(F.max("n")).first()[0] or 0
    if EXACT_MAX_CHARS and largest > EXACT_MAX_CHARS:
        raise ValueError(f"a corpus of {largest} characters is too large for one task: refine in bulk")
    bits = mdl.char_bits_of(segmented, objective)
    most = max_rounds or 1 << 30
    out = [segmented.schema[c] for c in [*by, *[b for b in tokens.BASE if b != "corpus"]]]
    schema = T.StructType([*out, T.StructField("stage", T.StringType()), T.StructField("cuts", T.ArrayType(T.IntegerType())), T.StructField("dl", T.DoubleType()), T.StructField("millis", T.LongType()), T.StructField("rounds", T.IntegerType()), T.StructField("evaluations", T.LongType())])

    # A task reads its corpus batch by batch in order of seq_id, and gives it back the same way: what it holds is the text, the other columns and some bytes a character.
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        texts, lengths, rows, cuts, fixed, keys = [], [], [], [], [], []

        def lists(b: pa.RecordBatch, name: str, kind) -> tuple[np.ndarray, np.ndarray]:
            c = b.column(name)
            return pc.fill_null(pc.list_value_length(c), 0).to_numpy(zero_copy_only=False).astype(np.int64), pc.list_flatten(c).to_numpy(zero_copy_only=False).astype(kind)

        for b in parts(batches):
            texts.append("".join(b.column("text").to_pylist()))
            lengths.append(pc.utf8_length(b.column("text")).to_numpy(zero_copy_only=False).astype(np.int64))
            cuts.append(lists(b, "cuts", np.int32))
            fixed.append(lists(b, "fixed", np.int32))
            n, h = lists(b, "scores", np.int64)
            if path == "random":
                h = np.fromiter((seeded(seed, i, g) for i, m in zip(b.column("seq_id").to_pylist(), n.tolist(), strict=True) for g in range(1, m + 1)), np.uint32, len(h))
            keys.append((n, None, h) if path == "random" else (n, *ranked(h)))
            # Without a copy the columns would keep the whole batch in memory.
            kept = pa.BufferOutputStream()
            with pa.ipc.new_stream(kept, pa.schema([b.schema.field(f.name) for f in out]), options=pa.ipc.IpcWriteOptions(compression="lz4")) as w:
                w.write_batch(b.select([f.name for f in out]))
            rows.append(kept.getvalue())
            name = b.column("corpus")[0].as_py()
        text = "".join(texts)
        del texts
        k = Kernel.of(text, np.concatenate(lengths), cuts, fixed, objective, bits.get(name, 0.0))
        del text, lengths, cuts, fixed
        down, up = sorted_paths(keys, k.starts)

        def record(stage: str, began: float, rounds: int):
            dl, millis, first = k.dl(), int((time.time() - began) * 1000), 0
            for kept in rows:
                r = pa.ipc.open_stream(kept).read_next_batch()
                n, gaps = k.cuts_of(first, first + len(r))
                first += len(r)
                same = [pa.repeat(pa.scalar(x, t), len(r)) for x, t in ((dl, pa.float64()), (millis, pa.int64()), (rounds, pa.int32()), (k.evaluations, pa.int64()))]
                made = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n)]), pa.int32()), pa.array(gaps, pa.int32()))
                yield pa.RecordBatch.from_arrays([*r.columns, pa.repeat(stage, len(r)), made, *same], names=schema.names)

        yield from record("initial", time.time(), 0)
        for i, stage in enumerate(stages):
            began = time.time()
            if "local" not in stages[i:]:
                del down, up
                down = up = None
            rounds = k.local(down, up, most) if stage == "local" else k.clean_up(most)
            yield from record(stage, began, rounds)

    return segmented.repartition(*by).sortWithinPartitions(*by, "seq_id").groupBy(*by).applyInArrow(run, schema)


def parts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The same rows, about PART_CHARS characters at a time: sorting a part's scores takes many bytes a character."""
    for b in batches:
        rows = max(1, len(b) * PART_CHARS // max(1, pc.sum(pc.utf8_length(b.column("text"))).as_py() or 0))
        for first in range(0, len(b), rows):
            yield b.slice(first, rows)


def last_stage(refined: DataFrame, stage: str = "cleanup") -> DataFrame:
    return refined.where(F.col("stage") == stage)


def cleanup_candidates(lexicon: DataFrame) -> DataFrame:
    """One round's offsets of every type with the change of code length each would bring."""
    return priced(split_candidates(lexicon), lexicon, False).select("corpus", "word", "left", "right", "occ", "p", "delta")
