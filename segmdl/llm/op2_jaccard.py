"""Exact similarity join of word-shingle sets in the metric space of Jaccard distance, for connected groups.

Most documents lie at distance 1 from any given document, so pivots are found where distance is below 1:

* a set's prefix, its shingles but for 80% of them, must meet the prefix of any set within distance 0.2, whatever the fixed order of
  shingles. Each prefix shingle is a region; a document at a border is replicated to each region of its prefix.
  Very frequent shingles come last in the order, so that common passages do not make regions of otherwise unrelated documents.
* each region takes its most central document as pivot. Distances to the pivot are computed exactly: documents within 0.2
  of it are linked, in time linear in the region.
* regions whose documents all hang together are done. The others join recursively: what is not yet connected gets pivots of
  its own, until regions are small or a level no longer halves what is left. In the last step the remaining pairs of different components are compared, but only within the window that the triangle inequality
  leaves: the distances to the region's pivot differ by at most 0.2.

Copies (equal sets) are represented by their smallest id throughout. Links inside a component may be left out, links that
connect components never are. Null and empty texts have no shingles and no links; equal rows share a set; repeated doc_ids are merged by
the id; extra columns are ignored; an empty table gives no rows.

A row without doc_id takes part under a key of its own text (62 bits of a hash, from 2**62 up) and comes back with a null doc_id. Its component_id is
the smallest doc_id of its group; in a group of such rows alone it is the smallest of their keys; without shingles it is a key of the row alone.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, clean_columns, components, give_back, mix, range_bits, released, shingle_set, without_ids, word_count, word_hashes

WIDTH, PERCENT = 5, 80
#: A shingle that more rows have is crowded and comes late in the order; which ones are is kept in 2**SLOT_BITS bits (8 MB).
CROWD, SLOT_BITS = 8, 26
#: Input bytes, as the optimizer estimates them, for each bucket of shingle hashes; a task sorts one bucket at a time.
BUCKET_BYTES = 8 << 20


def _key(*columns) -> F.Column:
    """A key for rows without doc_id: 62 bits of a hash, set above common ids."""
    return F.xxhash64(*columns).bitwiseAND(F.lit((1 << 62) - 1)).bitwiseOR(F.lit(1 << 62))


def _rows(docs: DataFrame) -> DataFrame:
    return clean_columns(docs, "doc_id", "text").select("doc_id", F.coalesce("text", F.lit("")).alias("text")).where("doc_id is not null")


def frequent_shingles(docs: DataFrame, width: int, scratch: Scratch) -> np.ndarray:
    """A bit table of fixed size: the slots (first SLOT_BITS bits of the hash) of shingles that more than CROWD rows have.

    Only the order of shingles depends on it, the same for all documents, so neither its size nor shared slots touch the result.
    Tasks send sorted blocks of 32-bit hashes by their first bits, four bytes a shingle and few rows."""
    spark = docs.sparkSession
    bucket_bits = range_bits(docs, BUCKET_BYTES, 12, 20)
    low_bits, parts = 32 - bucket_bits, int(spark.conf.get("spark.sql.shuffle.partitions"))

    def blocks(batches):
        held: list[np.ndarray] = []
        size = 0

        def sent():
            v = np.sort(np.concatenate(held))
            ends = np.searchsorted(v >> np.uint32(low_bits), np.arange((1 << bucket_bits) + 1))
            has = np.flatnonzero(np.diff(ends))
            return pa.RecordBatch.from_arrays([pa.array(has.astype(np.int32)), pa.array([v[ends[k] : ends[k + 1]].tobytes() for k in has.tolist()], pa.binary())], ["bucket", "block"])

        for text in texts_of(batches):
            s = (shingle_set(word_hashes(text), width) >> np.uint64(32)).astype(np.uint32)
            held.append(s)
            size += len(s)
            if size > 1 << 20:
                yield sent()
                held, size = [], 0
        if held:
            yield sent()

    def crowded(batches):
        last, held = None, []

        def table():
            v = np.sort(np.concatenate(held))
            often = v[: len(v) - CROWD][v[CROWD:] == v[: len(v) - CROWD]] if len(v) > CROWD else v[:0]
            bits = np.zeros(1 << (SLOT_BITS - bucket_bits), np.uint8)
            bits[(often >> np.uint32(32 - SLOT_BITS)) & np.uint32(len(bits) - 1)] = 1
            return pa.RecordBatch.from_arrays([pa.array([last], pa.int32()), pa.array([np.packbits(bits).tobytes()], pa.binary())], ["bucket", "bits"])

        for batch in batches:
            for bucket, block in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if bucket != last:
                    if held:
                        yield table()
                    last, held = bucket, []
                held.append(np.frombuffer(block, np.uint32))
        if held:
            yield table()

    sent = _rows(docs).select("text").mapInArrow(released(blocks), "bucket int, block binary")
    got = sent.repartition(parts, "bucket").sortWithinPartitions("bucket").mapInArrow(released(crowded), "bucket int, bits binary").toArrow()
    width = 1 << (SLOT_BITS - bucket_bits - 3)
    out = np.zeros((1 << bucket_bits, width), np.uint8)  # 8 MB, whatever the input
    for batch in got.to_batches():
        rows = batch.column(1)
        data = np.frombuffer(rows.buffers()[2], np.uint8)[rows.offset * width : (rows.offset + len(rows)) * width]  # all of one width
        out[batch.column(0).to_numpy()] = data.reshape(-1, width)
    return out.ravel()


def texts_of(batches, column: int = 0, step: int = 200):
    """The texts of Arrow batches, a few at a time as Python strings."""
    for batch in batches:
        c = batch.column(column)
        for i in range(0, len(c), step):
            yield from c.slice(i, step).to_pylist()


def signatures(docs: DataFrame, frequent: np.ndarray, width: int, percent: int):
    """doc_id, n, set identity (k1, k2) and prefix shingles of every row; and the broadcast that goes when they are kept."""
    shared = docs.sparkSession.sparkContext.broadcast(frequent)

    def run(batches):
        table = shared.value
        for batch in (b.slice(i, 500) for b in batches for i in range(0, b.num_rows, 500)):
            cols: list[list] = [[], [], [], [], []]
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                s = shingle_set(word_hashes(text), width)
                n = len(s)
                keep = n - -(-n * percent // 100) + 1 if n else 0
                slot = s >> np.uint64(64 - SLOT_BITS)
                hot = (table[slot >> np.uint64(3)] >> (7 - (slot & np.uint64(7))).astype(np.uint8) & 1).astype(bool)
                order = np.concatenate((s[~hot][:keep], s[hot]))
                one = mix(s + np.uint64(0x1234567))
                for col, value in zip(cols, (doc_id, n, int(one.sum(dtype=np.uint64).view(np.int64)) if n else 0, int(np.bitwise_xor.reduce(mix(one ^ np.uint64(0xABCDEF987))).view(np.int64)) if n else 0, order[:keep].view(np.int64)), strict=True):
                    col.append(value)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64())), strict=True)], ["doc_id", "n", "k1", "k2", "keys"])

    return _rows(docs).mapInArrow(released(run), "doc_id long, n long, k1 long, k2 long, keys array<long>"), shared


SLOTS = 1 << 22


def sets_of(docs: DataFrame, wanted: DataFrame, width: int) -> DataFrame:
    """(id, items) of the wanted ids, from the texts. A bit table of fixed size says which texts to read on; extra ones do no harm."""
    slot = lambda c: F.pmod(F.xxhash64(c), F.lit(SLOTS))
    words = wanted.select(slot(F.col("id")).alias("s")).groupBy(F.shiftright("s", 5).alias("w")).agg(F.expr("bit_or(shiftleft(1L, cast(pmod(s, 32) as int)))").alias("bits"))
    got = words.toArrow()  # at most SLOTS / 32 rows
    table = np.zeros(SLOTS // 32, np.int64)
    table[got["w"].to_numpy()] = got["bits"].to_numpy()
    shared = docs.sparkSession.sparkContext.broadcast(table)

    def run(batches):
        bits = shared.value
        for batch in batches:
            s = batch.column(2).to_numpy()
            hit = np.flatnonzero(bits[s >> 5] >> (s & 31) & 1)
            part = batch.take(pa.array(hit))
            ids, texts = part.column(0).to_pylist(), part.column(1)
            for a in range(0, len(ids), 500):
                items = [shingle_set(word_hashes(t), width).view(np.int64) for t in texts.slice(a, 500).to_pylist()]
                yield pa.RecordBatch.from_arrays([pa.array(ids[a : a + 500], pa.int64()), pa.array(items, pa.list_(pa.int64()))], ["id", "items"])

    return _rows(docs).select("doc_id", "text", slot(F.col("doc_id")).alias("slot")).mapInArrow(released(run), "id long, items array<long>")


def measured(docs: DataFrame, pairs: DataFrame, scratch: Scratch, name: str, width: int) -> DataFrame:
    """pairs (a, b) with the sizes of their intersection c and union u, from the texts of just those documents.

    The set of b travels to the pair and meets that of a."""
    pairs = scratch.save(pairs, f"pairs-{name}")
    sets = scratch.save(sets_of(docs, pairs.select(F.explode(F.array("a", "b")).alias("id")).distinct(), width), f"sets-{name}")
    one = sets.select(F.col("id").alias("b"), F.col("items").alias("y"))
    two = sets.select(F.col("id").alias("a"), F.col("items").alias("x"))
    both = pairs.join(one, "b").join(two, "a")
    common = both.select("a", "b", F.size("x").alias("nx"), F.size("y").alias("ny"), F.size(F.array_intersect("x", "y")).alias("c"))
    return common.select("a", "b", F.col("c").cast("long").alias("c"), (F.col("nx") + F.col("ny") - F.col("c")).cast("long").alias("u"))


def least_shared(na, nb, percent: int):
    """Prefix shingles that sets of these sizes share at least if they are within the distance.

    The one whose prefix ends first in the order has all but `size - prefix` of the common shingles inside both prefixes."""
    up = lambda x, y: F.floor((x + y - 1) / y)
    common = up((na + nb) * percent, F.lit(100 + percent))
    return F.greatest(F.lit(1), common - (up(F.greatest(na, nb) * percent, F.lit(100)) - 1))


def plausible(pairs: DataFrame, keys: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b, na, nb) that share as many prefix shingles as they must; keys: (id, ks), the shared prefix shingles of each document."""
    one, two = keys.select(F.col("id").alias("a"), F.col("ks").alias("x")), keys.select(F.col("id").alias("b"), F.col("ks").alias("y"))
    both = pairs.join(one, "a").join(two, "b")
    return both.where(F.size(F.array_intersect("x", "y")) >= least_shared(F.col("na"), F.col("nb"), percent)).select("a", "b")


def jaccard_components(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT, levels: int | None = None) -> DataFrame:
    """doc_id, n_shingles, component_id of every row of docs (doc_id, text). Regions join recursively until they are small or pivots divide them no
    further; levels bounds the recursion, if given, and changes no result."""
    groups, nameless = _groups(docs, width, percent, levels)
    if nameless is None:
        return groups
    return groups.unionByName(nameless.select(F.lit(None).cast("long").alias("doc_id"), "n_shingles", "component_id"))


def without_near_copies(docs: DataFrame) -> DataFrame:
    """docs with, of each group, the rows of the smallest doc_id; of a group without ids, one row of the text with the smallest key."""
    scratch = Scratch(docs.sparkSession, "copies")
    groups, nameless = _groups(docs, WIDTH, PERCENT, None)
    kept = without_ids(docs, "doc_id", scratch.save(groups.where("doc_id <> component_id").select("doc_id"), "ids"))
    if nameless is None:
        return kept
    firsts = nameless.where("n_shingles > 0 and _key = component_id").select("_key").distinct()
    rows = docs.where("doc_id is null").withColumn("_key", _key(F.lit("text"), F.coalesce("text", F.lit(""))))
    empty = rows.where(word_count(F.col("text")) == 0).drop("_key")
    one = rows.join(firsts, "_key", "left_semi").groupBy("_key").agg(F.min(F.struct(*docs.columns)).alias("v")).select("v.*")
    return kept.where("doc_id is not null").unionByName(empty).unionByName(one)


def _groups(docs: DataFrame, width: int, percent: int, levels: int | None) -> tuple[DataFrame, DataFrame | None]:
    """doc_id, n_shingles, component_id of the rows with doc_id; and _key, n_shingles, component_id of those without, if there are any."""
    scratch = Scratch(docs.sparkSession, "nameless")
    plain = clean_columns(docs, "doc_id", "text")
    rows = plain.where("doc_id is null").select(F.coalesce("text", F.lit("")).alias("text"))
    rows = scratch.save(rows.select(_key(F.lit("text"), F.col("text")).alias("_key"), "text"), "rows")
    if rows.isEmpty():
        return _components(docs, width, percent, levels), None
    texts = scratch.save(rows.groupBy("_key").agg(F.min("text").alias("text")), "texts")  # equal ones join once
    named = plain.where("doc_id is not null").select("doc_id", "text").unionByName(texts.select(F.col("_key").alias("doc_id"), "text"))
    found = scratch.save(_components(named, width, percent, levels), "found")
    keys = texts.select(F.col("_key").alias("doc_id"))
    real = found.join(keys, "doc_id", "left_anti")
    # An id above 2**62 may be larger than a key: groups named after a key take their smallest id, if they have one.
    named_by_key = real.join(keys.withColumnRenamed("doc_id", "component_id"), "component_id", "left_semi")
    least = scratch.save(named_by_key.groupBy("component_id").agg(F.min("doc_id").alias("_least")), "least")
    found = found.join(least, "component_id", "left").select("doc_id", "n_shingles", F.coalesce("_least", "component_id").alias("component_id"))
    real = found.join(keys, "doc_id", "left_anti")
    own = rows.select("_key", F.monotonically_increasing_id().alias("_row")).join(found.withColumnRenamed("doc_id", "_key"), "_key")
    component = F.when(F.col("n_shingles") == 0, _key(F.lit("row"), F.col("_row"))).otherwise(F.col("component_id"))
    return real, own.select("_key", "n_shingles", component.alias("component_id"))


def _components(docs: DataFrame, width: int, percent: int, levels: int | None) -> DataFrame:
    """doc_id, n_shingles, component_id of every row of docs (doc_id, text) that has a doc_id."""
    scratch = Scratch(docs.sparkSession, "jaccard")
    save = scratch.save
    frequent = frequent_shingles(docs, width, scratch)
    made, shared_order = signatures(docs, frequent, width, percent)
    sigs = save(made, "signatures")
    shared_order.destroy()
    del frequent, shared_order, made
    give_back()
    nonempty = sigs.where("n > 0")
    reps = nonempty.groupBy("k1", "k2", "n").agg(F.min("doc_id").alias("rep"))
    member = save(nonempty.select("doc_id", "n", "k1", "k2").join(reps, ["k1", "k2", "n"]).select("doc_id", "n", "rep"), "members")
    only = member.select(F.col("rep").alias("doc_id")).distinct()
    posted = nonempty.join(only, "doc_id", "left_semi").select(F.posexplode("keys").alias("pos", "key"), F.col("doc_id").alias("id"), "n")
    # Of two near sets the smaller one has the first common shingle within a shorter prefix still.
    posted = posted.select("key", "id", (F.col("pos") <= F.col("n") - F.ceil(F.col("n") * (2 * percent) / (100 + percent))).alias("early"))
    # Regions: prefix shingles of two documents at least, one of which has it early.
    shared = save(posted.withColumn("m", F.count("*").over(Window.partitionBy("key"))).where("m > 1"), "regions")
    central = shared.groupBy("id").agg(F.sum("m").alias("weight"))
    central = central.join(member.where("doc_id = rep").select(F.col("doc_id").alias("id"), "n").distinct(), "id")
    shared = save(shared.join(central, "id").select("key", "id", "n", "weight", "early"), "weighted")
    scratch.drop("regions")
    keys = save(shared.groupBy("id").agg(F.collect_list("key").alias("ks")), "keys")  # within a document's own prefix
    sizes_fit = (F.least("na", "nb") * 100 >= F.greatest("na", "nb") * percent)
    linked = F.col("c") * 100 >= F.col("u") * percent
    far = (100 - percent) / 100 + 1e-9
    links, comp = None, None
    of_key = Window.partitionBy("key")
    live = shared.withColumn("any", F.max("early").over(of_key)).where("any").select("key", "id", "n", "weight", "early", F.col("id").alias("comp"), F.lit(None).cast("double").alias("d"), F.lit(None).cast("long").alias("p"))
    level, rows_before = -1, None
    while True:
        level += 1
        # The pivot: most central; from the second level on, of another component than the region's last pivot.
        best = live.where("p is null or comp <> p").groupBy("key").agg(F.max_by(F.struct("id", "n", "comp"), F.struct("weight", F.negative("id"))).alias("v"))
        star = live.join(best, "key").select("key", "id", "n", "weight", "early", "comp", F.col("d").alias("last_d"), F.col("v.id").alias("pivot"), F.col("v.n").alias("pn"), F.col("v.comp").alias("pc"))
        star = save(star, f"star-{level}")
        tried = star.where("comp <> pc").select(F.col("pivot").alias("a"), F.col("id").alias("b"), F.col("pn").alias("na"), F.col("n").alias("nb")).where(sizes_fit).distinct()
        dist = save(measured(docs, plausible(tried, keys, percent), scratch, f"{level}", width), f"dist-{level}")
        new = dist.where(linked).select("a", "b")
        links = save(new if links is None else links.unionByName(new), f"links-{level}")
        comp = save(components(links, scratch, f"cc{level}"), f"comp-{level}")
        now = star.join(comp.select(F.col("node").alias("id"), F.col("comp").alias("c2")), "id", "left").withColumn("comp", F.coalesce("c2", "id")).drop("c2")
        now = now.join(comp.select(F.col("node").alias("pivot"), F.col("comp").alias("c2")), "pivot", "left").withColumn("pc", F.coalesce("c2", "pivot")).drop("c2")
        known = dist.select(F.col("a").alias("pivot"), F.col("b").alias("id"), (1 - F.col("c") / F.col("u")).alias("d"))
        now = now.join(known, ["pivot", "id"], "left")
        now = now.withColumn("many", (F.min("comp").over(of_key) < F.max("comp").over(of_key)) & F.max("early").over(of_key)).where("many")
        live = save(now.select("key", "id", "n", "weight", "early", "comp", F.when(F.col("id") == F.col("pivot"), 0.0).otherwise(F.col("d")).alias("d"), F.col("pc").alias("p")), f"live-{level}")
        scratch.drop(f"sets-{level}", *([f"star-{level - 1}", f"live-{level - 1}"] if level else []))
        rows = live.count()
        small = not rows or live.groupBy("key").count().agg(F.max("count")).first()[0] <= CROWD
        if small or level + 1 == levels or (rows_before is not None and 2 * rows > rows_before):
            break
        rows_before = rows
    if rows:
        sized = live.withColumn("m", F.count("*").over(of_key))
        near = F.col("l.d").isNull() | F.col("r.d").isNull() | (F.abs(F.col("l.d") - F.col("r.d")) <= far)
        # l is the larger set, r the smaller one; of equal sizes l has the smaller id.
        fits = (F.col("r.n") * 100 >= F.col("l.n") * percent) & ((F.col("l.n") > F.col("r.n")) | ((F.col("l.n") == F.col("r.n")) & (F.col("l.id") < F.col("r.id"))))
        meet = (F.col("l.key") == F.col("r.key")) & (F.col("l.comp") != F.col("r.comp")) & fits & near
        pair = [F.col("l.id").alias("a"), F.col("r.id").alias("b"), F.col("l.n").alias("na"), F.col("r.n").alias("nb")]
        few = sized.where(F.col("m") <= CROWD)
        few = few.alias("l").join(few.where("early").alias("r"), meet).select(*pair).distinct()
        # In crowded regions the pairs are sifted as they meet, and each is kept in its first common region only.
        many = sized.where(F.col("m") > CROWD).join(keys, "id")
        own = many.groupBy("id").agg(F.collect_list("key").alias("es_all"), F.collect_list(F.when(F.col("early"), F.col("key"))).alias("es"))
        many = many.join(own, "id")
        first = F.element_at(F.array_intersect("r.es", "l.es_all"), 1) == F.col("l.key")
        sifted = (F.size(F.array_intersect("r.ks", "l.ks")) >= least_shared(F.col("l.n"), F.col("r.n"), percent)) & first
        many = many.alias("l").join(many.where("early").alias("r"), meet & sifted).select("l.id", "r.id").toDF("a", "b")
        rest = plausible(few, keys, percent).unionByName(many).distinct()
        new = measured(docs, rest, scratch, "all", width).where(linked).select("a", "b")
        links = save(links.unionByName(new), "links-all")
        comp = save(components(links, scratch, "cc-all"), "comp-all")
    out = member.join(comp.select(F.col("node").alias("rep"), "comp"), "rep", "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("comp", "rep").alias("component_id"))
    return out.unionByName(sigs.where("n = 0").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id")))
