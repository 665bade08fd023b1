"""MinHash near-duplicate detection on HyperMinHash sketches.

1. Every text becomes its set of word shingles, a 128-bit fingerprint of that set and a sketch. Equal sets are one class, represented by
   its least id; copies are never compared again.
2. The compressed registers are banded. Each bucket gets as centre its member with the most company over all bands - the original of a
   group of near copies rather than an arbitrary one - and members are paired with centres, never with each other.
3. Of its centres each representative takes the one with the best collision-corrected estimate; estimates far below the threshold are
   dropped by a margin of ``MARGIN`` standard errors. The pair is confirmed on the full shingle sets, and links are joined to components.
4. Buckets that now lie inside one component are done. In the others all pairs between *different* components are compared, block by
   block: estimated on sketches, and confirmed on the full sets where likely; so no link is lost to the choice of centres, and a large
   group of copies, being one component, costs no pairs.

With ``ROWS`` registers a band and ``BANDS`` bands a pair of similarity 0.8 shares a bucket with probability 0.99995.

Null and empty texts (no words) have no shingles and are linked with nothing. With fewer words than ``width`` the whole sequence is the only
shingle. Rows with a null id take no part: their component is null and they are kept. There is one result row per row: rows that repeat an id
with the same set of shingles are one document, rows that repeat it with another set are documents of their own that only text links.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphshard.llm import sketch
from graphshard.llm.common import Batches, IdFilter, drop_durable, durable, freed, mix, overlap, shingle_set, table
from graphshard.llm.graph import components

BANDS, ROWS, MARGIN, BLOCK = 25, 5, 4.0, 256
PERCENT = 80


def _set_row(u: np.ndarray) -> tuple[int, int, int, bytes]:
    with np.errstate(over="ignore"):
        one = int(mix(u).sum(dtype=np.uint64)) if len(u) else 0
        two = int(np.bitwise_xor.reduce(mix(u ^ np.uint64(0xA5A5A5A5DEADBEEF)))) if len(u) else 0
    return len(u), one - (1 << 63), two - (1 << 63), sketch.registers(u).tobytes()


def sketches(docs: DataFrame, width: int) -> DataFrame:
    """(doc_id, n, f1, f2, sketch) of every row."""

    def run(batches: Batches) -> Batches:
        for b in batches:
            rows = [_set_row(shingle_set(t.as_py(), width)) for t in b.column(1)]
            cols = list(zip(*rows, strict=True)) if rows else [[]] * 4
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.binary())
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, t) for c, t in zip(cols, kinds, strict=True))], names=["doc_id", "n", "f1", "f2", "sketch"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(freed(run), "doc_id long, n long, f1 long, f2 long, sketch binary")


def _regs(col: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(col.to_pylist()), np.uint16).reshape(-1, sketch.BUCKETS)


def _band_rows(reps: DataFrame, bands: int, rows: int) -> DataFrame:
    """(key, rep): a row a band."""

    def run(batches: Batches) -> Batches:
        for b in batches:
            keys = sketch.bands(_regs(b.column(1)), bands, rows)
            rep = np.repeat(b.column(0).to_numpy(), bands)
            yield pa.RecordBatch.from_arrays([pa.array(keys.ravel().view(np.int64)), pa.array(rep)], names=["key", "rep"])

    return reps.select("rep", "sketch").mapInArrow(freed(run), "key long, rep long")


def _likely(ra: np.ndarray, rb: np.ndarray, na: np.ndarray, nb: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Estimates, and which pairs may still reach the threshold: by their sizes and by the estimate with its margin."""
    est = sketch.similarity(ra, rb, na, nb)
    either = ((ra != sketch.EMPTY) | (rb != sketch.EMPTY)).sum(axis=1)
    t = percent / 100
    slack = MARGIN * np.sqrt(t * (1 - t) / np.maximum(1, either))
    return est, (est >= t - slack) & (100 * np.minimum(na, nb) >= percent * np.maximum(na, nb))


def _estimated(pairs: DataFrame, reps: DataFrame, percent: int) -> DataFrame:
    """(a, b, est) of the pairs that may reach the threshold."""

    def run(batches: Batches) -> Batches:
        for t in batches:
            if t.num_rows:
                est, ok = _likely(_regs(t.column("sa")), _regs(t.column("sb")), t.column("na").to_numpy(), t.column("nb").to_numpy(), percent)
                yield pa.RecordBatch.from_arrays([t.column("a"), t.column("b"), pa.array(est)], names=["a", "b", "est"]).filter(pa.array(ok))

    a = reps.select(F.col("rep").alias("a"), F.col("n").alias("na"), F.col("sketch").alias("sa"))
    b = reps.select(F.col("rep").alias("b"), F.col("n").alias("nb"), F.col("sketch").alias("sb"))
    return pairs.join(a, "a").join(b, "b").select("a", "b", "na", "nb", "sa", "sb").mapInArrow(freed(run), "a long, b long, est double")


def _texts(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """(id, text) of a few more rows of docs than those with the given ids: what a join on them then has to shuffle.

    Written once, so that the filter's Python workers are not alive beside those of the stage that reads the texts.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("id"), F.col("text").cast("string").alias("text"))
    return durable(IdFilter(ids, "id").rows(rows, "id", inside=True), "texts")


def _confirmed(pairs: DataFrame, docs: DataFrame, width: int, percent: int) -> DataFrame:
    """(a, b) of the pairs that reach the threshold on their full shingle sets, recomputed from the whole texts."""

    def run(batches: Batches) -> Batches:
        last, held = None, None
        for t in batches:
            keep = []
            for b, ta, tb in zip(t.column("b").to_pylist(), t.column("ta"), t.column("tb"), strict=True):
                if b != last:
                    last, held = b, shingle_set(tb.as_py(), width)
                u = shingle_set(ta.as_py(), width)
                both = overlap(u, held)
                keep.append(bool(len(u)) and 100 * both >= percent * (len(u) + len(held) - both))
            yield t.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    pairs = durable(pairs.select("a", "b"), "pairs")
    texts = _texts(docs, pairs.select(F.explode(F.array("a", "b")).alias("id")))
    a, b = texts.select(F.col("id").alias("a"), F.col("text").alias("ta")), texts.select(F.col("id").alias("b"), F.col("text").alias("tb"))
    return pairs.join(a, "a").join(b, "b").select("a", "b", "ta", "tb").mapInArrow(freed(run), "a long, b long").distinct()


def _shared(reps: DataFrame, bands: int, rows: int) -> DataFrame:
    """(key, rep, c) of the buckets with c > 1 members."""
    keyed = durable(_band_rows(reps, bands, rows), "bands")
    counts = keyed.groupBy("key").agg(F.count("*").alias("c")).where("c > 1")
    out = durable(keyed.join(counts, "key"), "buckets")
    drop_durable(keyed)
    return out


def _first_pairs(shared: DataFrame) -> DataFrame:
    """Each representative with the centres of its buckets."""
    company = shared.groupBy("rep").agg(F.sum("c").alias("company"))
    centre = shared.join(company, "rep").groupBy("key").agg(F.max_by("rep", F.struct("company", -F.col("rep"))).alias("centre"))
    return shared.join(centre, "key").where("rep <> centre").select(F.col("rep").alias("a"), F.col("centre").alias("b")).distinct()


CELL = ["key", "i", "j"]


def _cells(shared: DataFrame, labels: DataFrame) -> DataFrame:
    """(key, i, j, probe, rep, component): the members of buckets that lie in more than one component, dealt to cells.

    In a bucket the members outside its largest component are probes. Probes and members are cut into blocks of about ``BLOCK``; a cell
    is one block of each, so a task holds two blocks at a time however large a bucket is.
    """
    keyed = shared.join(labels, "rep")
    parts = keyed.groupBy("key", "component").agg(F.count("*").alias("n"))
    mixed = parts.groupBy("key").agg(F.sum("n").alias("members"), F.max("n").alias("most"), F.count("*").alias("kinds"), F.max_by("component", F.struct("n", -F.col("component"))).alias("largest")).where("kinds > 1")
    mixed = mixed.select("key", "largest", F.ceil(F.col("members") / BLOCK).cast("int").alias("mb"), F.ceil((F.col("members") - F.col("most")) / BLOCK).cast("int").alias("pb"))
    inside = keyed.join(mixed, "key").withColumn("h", F.xxhash64("rep", F.lit(7)))
    base = inside.withColumn("i", F.pmod("h", F.col("mb"))).withColumn("j", F.explode(F.sequence(F.lit(0), F.col("pb") - 1)))
    probe = inside.where("component <> largest").withColumn("j", F.pmod("h", F.col("pb"))).withColumn("i", F.explode(F.sequence(F.lit(0), F.col("mb") - 1)))
    columns = [F.col("key"), F.col("i").cast("int").alias("i"), F.col("j").cast("int").alias("j"), "probe", "rep", "component"]
    return base.withColumn("probe", F.lit(False)).select(columns).unionByName(probe.withColumn("probe", F.lit(True)).select(columns))


def _by_cell(cells: DataFrame, work, schema: str) -> DataFrame:
    """Applies ``work(cell table) -> batch or None`` to each cell, streaming over sorted partitions."""

    def run(batches: Batches) -> Batches:
        held: list[pa.RecordBatch] = []
        last = None

        def flush() -> Batches:
            if held and (out := work(pa.Table.from_batches(held).combine_chunks())) is not None:
                yield out
            held.clear()

        for b in batches:
            if not b.num_rows:
                continue
            at = [b.column(c).to_numpy() for c in CELL]
            cuts = [0, *(np.flatnonzero(np.any([x[1:] != x[:-1] for x in at], axis=0)) + 1).tolist(), b.num_rows]
            for x, y in zip(cuts, cuts[1:], strict=False):
                now = tuple(int(c[x]) for c in at)
                if now != last:
                    yield from flush()
                    last = now
                held.append(b.slice(x, y - x))
        yield from flush()

    return cells.repartition(*CELL).sortWithinPartitions(*CELL, "probe", "rep").mapInArrow(freed(run), schema)


class Cell:
    """The pairs of a cell that are to be compared: of different components, likely enough, and not met in an earlier band."""

    def __init__(self, t: pa.Table, regs: np.ndarray, n: np.ndarray, bands: int, rows: int, percent: int):
        self.rep, self.component, probe = (t.column(c).to_numpy() for c in ("rep", "component", "probe"))
        self.key, self.regs, self.n, self.percent = t.column("key")[0].as_py(), regs, n, percent
        self.own, self.other = np.flatnonzero(probe), np.flatnonzero(~probe)
        self.keys = sketch.bands(regs, bands, rows).view(np.int64)

    def likely(self, p: int) -> tuple[np.ndarray, np.ndarray]:
        c = self.other[self.component[self.other] != self.component[p]]
        if len(c):
            c = c[self.keys[c, (self.keys[c] == self.keys[p]).argmax(axis=1)] == self.key]
        if not len(c):
            return c, np.zeros(0)
        est, ok = _likely(np.broadcast_to(self.regs[p], (len(c), sketch.BUCKETS)), self.regs[c], np.full(len(c), self.n[p]), self.n[c], self.percent)
        return c[ok], est[ok]


def _cross_links(shared: DataFrame, reps: DataFrame, labels: DataFrame, docs: DataFrame, width: int, percent: int, bands: int, rows: int) -> DataFrame:
    """(a, b) links between different components.

    Sketches alone first tell which members have any likely pair; only their texts are then brought to the cells, where pairs are confirmed on the full
    sets, likeliest first, until a probe and a component are linked. No pair that is not a link leaves a cell.
    """

    def takes_part(t: pa.Table) -> pa.RecordBatch | None:
        cell = Cell(t, _regs(t.column("sketch").combine_chunks()), t.column("n").to_numpy(), bands, rows, percent)
        use = np.zeros(t.num_rows, bool)
        for p in cell.own:
            c, _ = cell.likely(p)
            use[c] = True
            use[p] |= len(c) > 0
        return t.select([*CELL, "probe", "rep", "component"]).filter(pa.array(use)).combine_chunks().to_batches()[0] if use.any() else None

    def confirm(t: pa.Table) -> pa.RecordBatch | None:
        sets = [shingle_set(x.as_py(), width) for x in t.column("text")]
        cell = Cell(t, np.array([sketch.registers(u) for u in sets]), np.array([len(u) for u in sets]), bands, rows, percent)
        found = []
        for p in cell.own:
            c, est = cell.likely(p)
            done = set()
            for q in c[np.argsort(-est, kind="stable")].tolist():
                if (to := int(cell.component[q])) not in done:
                    both = overlap(sets[p], sets[q])
                    if 100 * both >= percent * (len(sets[p]) + len(sets[q]) - both):
                        done.add(to)
                        found.append((int(cell.rep[p]), int(cell.rep[q])))
        if not found:
            return None
        return pa.RecordBatch.from_arrays([pa.array([f[0] for f in found]), pa.array([f[1] for f in found])], names=["a", "b"])

    cells = _cells(shared, labels).join(reps.select("rep", "n", "sketch"), "rep")
    part = durable(_by_cell(cells, takes_part, "key long, i int, j int, probe boolean, rep long, component long"), "cells")
    texts = _texts(docs, part.select(F.col("rep").alias("id")))
    return _by_cell(part.join(texts.withColumnRenamed("id", "rep"), "rep"), confirm, "a long, b long").distinct()


def _conflicting(every: DataFrame) -> bool:
    """Whether some id comes with two sets of shingles."""
    sets = every.where("doc_id is not null").groupBy("doc_id").agg(*(f(c).alias(f"{f.__name__}_{c}") for c in ("n", "f1", "f2") for f in (F.min, F.max)))
    return bool(sets.where("min_n <> max_n or min_f1 <> max_f1 or min_f2 <> max_f2").limit(1).count())


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = PERCENT, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept): one row per row of ``docs``.

    Documents are linked when 100 * intersection >= percent * union of their shingle sets; a component's id is its least doc_id.
    """
    if bands * rows > sketch.BUCKETS:
        raise ValueError("a sketch has too few registers for so many bands")
    every = durable(sketches(docs, width), "sketches")
    if _conflicting(every):  # an id does not tell documents apart: rows get numbers of their own, fixed by writing them
        drop_durable(every)
        keyed = durable(docs.where("doc_id is not null").select(F.monotonically_increasing_id().alias("doc_id"), F.col("doc_id").cast("long").alias("own"), F.col("text").cast("string").alias("text")), "rows")
        found = durable(_linked(keyed, durable(sketches(keyed, width), "sketches"), width, percent, bands, rows), "by-row").join(keyed.select("doc_id", "own"), "doc_id")
        least = found.groupBy("component_id").agg(F.min("own").alias("least"))
        found = found.join(least, "component_id").select(F.col("own").alias("doc_id"), "n_shingles", F.col("least").alias("component_id"), (F.col("own") == F.col("least")).alias("kept"))
        null = sketches(docs.where("doc_id is null"), width).select("doc_id", F.col("n").alias("n_shingles"), F.lit(None).cast("long").alias("component_id"), F.lit(True).alias("kept"))
        return found.unionByName(null)
    return _linked(docs, every, width, percent, bands, rows)


def _linked(docs: DataFrame, every: DataFrame, width: int, percent: int, bands: int, rows: int) -> DataFrame:
    """The result for documents whose ids tell their sets apart."""
    reps = durable(every.where("n > 0 and doc_id is not null").groupBy("n", "f1", "f2").agg(F.min("doc_id").alias("rep"), F.first("sketch").alias("sketch")), "classes")

    shared = _shared(reps, bands, rows)
    near = _estimated(_first_pairs(shared), reps, percent)
    best = near.groupBy("a").agg(F.max_by("b", F.struct("est", -F.col("b"))).alias("b"))
    tried = best.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    links = durable(_confirmed(tried, docs, width, percent), "links")
    found = components(links)
    labels = durable(reps.select("rep").join(found.select(F.col("id").alias("rep"), "component"), "rep", "left").select("rep", F.coalesce("component", "rep").alias("component")), "labelled")

    more = durable(_cross_links(shared, reps, labels, docs, width, percent, bands, rows), "links")
    drop_durable(shared)
    if more.limit(1).count():
        final = components(links.unionByName(more))
        labels = reps.select("rep").join(final.select(F.col("id").alias("rep"), "component"), "rep", "left").select("rep", F.coalesce("component", "rep").alias("component"))
    classes = reps.select("n", "f1", "f2", "rep").join(labels, "rep").select("n", "f1", "f2", "component")
    out = every.select("doc_id", "n", "f1", "f2").join(classes, ["n", "f1", "f2"], "left")
    own = F.when(F.col("doc_id").isNull(), F.lit(None).cast("long")).otherwise(F.coalesce("component", "doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), own.alias("component_id"), F.coalesce(F.col("doc_id") == own, F.lit(True)).alias("kept"))


def _keep_one_row(docs: DataFrame, width: int, percent: int) -> DataFrame:
    """``keep_one`` where ids repeat: of a component the row of least id stays, of equal ids that with the least hash of its text."""
    keyed = durable(docs.withColumn("_row", F.monotonically_increasing_id()), "rows")
    known = keyed.where("doc_id is not null")
    found = near_duplicates(known.select(F.col("_row").alias("doc_id"), "text"), width, percent)
    order = known.select("_row", F.struct(F.col("doc_id").cast("long").alias("id"), F.xxhash64("text").alias("h"), "_row").alias("o"))
    first = found.select(F.col("doc_id").alias("_row"), F.col("component_id").alias("c")).join(order, "_row").groupBy("c").agg(F.min("o").alias("o")).select(F.col("o._row").alias("_row"))
    return known.join(first, "_row", "left_semi").select(docs.columns).unionByName(keyed.where("doc_id is null").select(docs.columns))


def keep_one(docs: DataFrame, width: int = 5, percent: int = PERCENT) -> DataFrame:
    """The rows of ``docs`` without all but one of each component, the one of least id; rows with a null id stay.

    Rows that repeat an id with another text go only where they are near copies of one that stays.
    """
    ids = docs.where("doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("id")).count()
    if ids.where("count > 1").limit(1).count():
        return _keep_one_row(docs, width, percent)
    found = durable(near_duplicates(docs, width, percent), "near")
    gone = IdFilter(found.where("not kept"), "doc_id")
    kept = found.where("kept and doc_id is not null").select(F.col("doc_id").alias("_kept_id"))
    doubtful = gone.rows(docs, "doc_id", inside=True)
    return gone.rows(docs, "doc_id", inside=False).unionByName(doubtful.join(kept, doubtful["doc_id"].cast("long") == kept["_kept_id"], "left_semi"))


def op5_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), width=2)
