"""Exact matching and alignment as supersteps of joins and aggregates, for graphs too large for one place, and without Python workers.

A slice of W rows is solved by rounds. A round sends the changed columns of the frontier along edges with a word-parallel step of
BIGINT expressions, takes row-wise minima with partial aggregation before the shuffle, and keeps what improved. Each round is
written to the shared folder. The path of an optimum has at most two nodes a read character, so rounds are bounded.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spellgraph.functions.bits import pattern_masks, score_at, word_step
from spellgraph.schema import SequenceGraph
from spellgraph.session import delete, materialize

#: Rows of a slice. Row values travel as columns s1 to sW of partial minima.
W = 24


def _zero() -> Column:
    return F.lit(0).cast("long")


def exact_states(g: SequenceGraph, reads: DataFrame, w: int = 32) -> DataFrame:
    """(read_id, slice, node_id, state): bit k of a slice is set iff a path ending at the node spells the prefix that ends there.
    Slices go in order; the bit that enters a slice is the tail's last bit of the slice before. States of 0 have no row."""
    masks = materialize(pattern_masks(reads, w), "masks")
    last = masks.agg(F.max("slice")).first()[0]
    own = g.nodes.join(masks, g.nodes.label == masks.ch).select("read_id", "slice", "node_id", "mask")
    done = None
    for t in range((last if last is not None else -1) + 1):
        mine = materialize(own.where(F.col("slice") == t).drop("slice"), "own-masks")
        if t == 0:
            state = mine.select("read_id", "node_id", F.col("mask").bitwiseAND(F.lit(1).cast("long")).alias("state")).where("state <> 0")
        else:
            entering = before.where(F.shiftright("state", w - 1).bitwiseAND(F.lit(1).cast("long")) == 1).select("read_id", F.col("node_id").alias("src"))
            state = entering.join(g.edges, "src").select("read_id", F.col("dst").alias("node_id")).distinct().join(mine, ["read_id", "node_id"])
            state = state.select("read_id", "node_id", F.col("mask").bitwiseAND(F.lit(1).cast("long")).alias("state")).where("state <> 0")
        state = frontier = materialize(state, "states")
        while frontier.limit(1).count():
            sent = frontier.join(g.edges, frontier.node_id == g.edges.src).select("read_id", F.col("dst").alias("node_id"), F.shiftleft("state", 1).alias("bits"))
            sent = sent.groupBy("read_id", "node_id").agg(F.bit_or("bits").alias("bits")).join(mine, ["read_id", "node_id"])
            sent = sent.select("read_id", "node_id", F.col("bits").bitwiseAND(F.col("mask")).alias("bits")).where("bits <> 0")
            both = sent.join(state, ["read_id", "node_id"], "full").select("read_id", "node_id", F.coalesce("state", _zero()).alias("old"), F.coalesce("state", _zero()).bitwiseOR(F.coalesce("bits", _zero())).alias("state"))
            both = materialize(both, "states")
            frontier = both.where("state <> old").select("read_id", "node_id", "state")
            state = both.select("read_id", "node_id", "state")
        before = state
        rows = state.select("read_id", F.lit(t).alias("slice"), "node_id", "state")
        done = rows if done is None else done.union(rows)
    return done if done is not None else masks.select("read_id", "slice", _zero().alias("node_id"), F.col("mask").alias("state")).limit(0)


def exact_ends(g: SequenceGraph, reads: DataFrame, w: int = 32) -> DataFrame:
    """(read_id, node_id) where a path that spells the whole read ends."""
    n = reads.select("read_id", F.length("seq").alias("n")).where("n > 0")
    s = exact_states(g, reads, w).join(n, "read_id").where(F.col("slice") == F.expr(f"(n - 1) div {w}"))
    return s.where(F.call_function("shiftright", F.col("state"), ((F.col("n") - 1) % w).cast("int")).bitwiseAND(F.lit(1).cast("long")) == 1).select("read_id", "node_id")


def _values(before: Column, vp: Column, vn: Column, w: int) -> list[Column]:
    return [score_at(before, vp, vn, F.lit(k)).cast("int") for k in range(1, w + 1)]


def _encoded(values: list[Column], before: Column) -> tuple[Column, Column]:
    tops = [before, *values[:-1]]
    bit = lambda sign: reduce(lambda a, b: a + b, (F.when(v - t == sign, F.lit(1 << k).cast("long")).otherwise(_zero()) for k, (v, t) in enumerate(zip(values, tops))))
    return bit(1), bit(-1)


def align_scores(g: SequenceGraph, reads: DataFrame, max_distance: int | None = None, w: int = W) -> DataFrame:
    """(read_id, node_id, score) of all nodes; an empty read has score 0 everywhere, a null one no rows.

    max_distance: columns whose scores in a slice all exceed it are not sent on; scores up to it stay exact, larger ones may not be.
    """
    names = [f"s{k}" for k in range(1, w + 1)]
    lengths = reads.select("read_id", F.length("seq").alias("n")).where("n > 0")
    masks = materialize(pattern_masks(reads, w), "masks")
    last = masks.agg(F.max("slice")).first()[0]
    base = materialize(lengths.crossJoin(g.nodes).select("read_id", "n", "node_id", "label", F.lit(0).alias("before")), "grid")  # every node has a column for every read
    out = None
    full = F.lit((1 << w) - 1).cast("long")
    for t in range((last if last is not None else -1) + 1):
        m = masks.where(F.col("slice") == t).select("read_id", F.col("ch").alias("label"), "mask")
        cells = base.where(F.col("n") > t * w).join(m, ["read_id", "label"], "left").select("read_id", "n", "node_id", "label", "before", F.coalesce("mask", _zero()).alias("eq"))
        # from the virtual start, and down from the value above
        start = F.lit(t * w)
        hin = F.greatest(F.lit(-1), F.least(F.lit(1), F.col("before") - start))
        vp, vn, _ = word_step(full, _zero(), F.col("eq"), hin, w)
        cells = cells.select("*", vp.alias("_p"), vn.alias("_n"), (start + hin).alias("_b"))
        first = [F.least(a, F.col("before") + k) for k, a in enumerate(_values(F.col("_b"), F.col("_p"), F.col("_n"), w), 1)]
        state = cells.select("read_id", "n", "node_id", "label", "before", "eq", *(v.alias(c) for v, c in zip(first, names)))
        state = state.withColumn("changed", F.lit(True))
        state = materialize(state, "columns")
        while True:
            frontier = state.where("changed")
            if max_distance is not None:
                frontier = frontier.where(F.least(*names) <= max_distance)
            if not frontier.limit(1).count():
                break
            vp, vn = _encoded([F.col(c) for c in names], F.col("before"))
            sent = frontier.select("read_id", F.col("node_id").alias("src"), F.col("before").alias("_tb"), vp.alias("_p"), vn.alias("_n")).join(g.edges, "src")
            heads = state.select("read_id", F.col("node_id").alias("dst"), F.col("before").alias("_hb"), "eq")
            sent = sent.join(heads, ["read_id", "dst"])
            hin = F.greatest(F.lit(-1), F.least(F.lit(1), F.col("_hb") - F.col("_tb")))
            p2, n2, _ = word_step(F.col("_p"), F.col("_n"), F.col("eq"), hin, w)
            sent = sent.select("read_id", F.col("dst").alias("node_id"), (F.col("_tb") + hin).alias("_b"), p2.alias("_p"), n2.alias("_n"))
            sent = sent.select("read_id", "node_id", *(v.alias(c) for v, c in zip(_values(F.col("_b"), F.col("_p"), F.col("_n"), w), names)))
            best = sent.groupBy("read_id", "node_id").agg(*(F.min(c).alias(f"m{c}") for c in names))
            both = state.join(best, ["read_id", "node_id"], "left")
            new = {c: F.least(F.col(c), F.coalesce(F.col(f"m{c}"), F.col(c))) for c in names}
            better = reduce(lambda a, b: a | b, (F.coalesce(F.col(f"m{c}") < F.col(c), F.lit(False)) for c in names))
            old, state = state, materialize(both.select("read_id", "n", "node_id", "label", "before", "eq", *(new[c].alias(c) for c in names), better.alias("changed")), "columns")
            delete(g.nodes.sparkSession, old)
        at = F.col("n") - t * w
        end = reduce(lambda a, k: F.when(at == k, F.col(f"s{k}")).otherwise(a), range(1, w), F.col(f"s{w}"))
        rows = state.where(F.col("n") <= (t + 1) * w).select("read_id", "node_id", end.cast("int").alias("score"))
        out = rows if out is None else out.union(rows)
        base = state.where(F.col("n") > (t + 1) * w).select("read_id", "n", "node_id", "label", F.col(f"s{w}").alias("before"))
    empty = reads.where(F.length("seq") == 0).select("read_id").crossJoin(g.nodes.select("node_id")).select("read_id", "node_id", F.lit(0).alias("score"))
    return out.unionByName(empty) if out is not None else empty


def merge_columns(pairs: DataFrame, keys: list[str], w: int = 32) -> DataFrame:
    """Row-wise minimum of columns given as (keys, before, vp, vn) with several rows a key: (keys, row, score)."""
    rows = pairs.select(*keys, F.explode(F.sequence(F.lit(0), F.lit(w))).alias("row"), "before", "vp", "vn")
    value = score_at(F.col("before"), F.col("vp"), F.col("vn"), F.col("row"))
    return rows.groupBy(*keys, "row").agg(F.min(value).cast("int").alias("score"))


