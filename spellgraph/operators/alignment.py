"""Exact matching and optimal alignment of reads against a graph held in memory, one Arrow batch of reads at a time.

The graph is broadcast once (its size is checked), reads are partitioned; results need no shuffle. Larger graphs go through
plans.halo or plans.relational.
"""

from __future__ import annotations

import pickle
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spellgraph import schema
from spellgraph.kernels import cell, solve, spelled
from spellgraph.kernels import rows as rows_of_cells
from spellgraph.operators.topology import to_csr
from spellgraph.schema import SequenceGraph

#: Reads that are lanes of one walk over the graph, and the bound on nodes times lanes of a slice.
LANES, CELLS = 1024, 1 << 25
#: Reads that are looked up together, bits of one row over all nodes.
SPELLED_LANES = 1 << 13
#: Rows of a batch that repeats what equal strings have.
MOST_ROWS = 1 << 21

_graphs: dict[str, object] = {}


def on_reads(g: SequenceGraph, reads: DataFrame, kernel, out_schema: str, names: list[str], types: list, lanes: int = LANES, sort: bool = True, each: bool = True, tasks: int = 1, cells: int = CELLS) -> DataFrame:
    """kernel(csr, ids, seqs) -> columns, over batches of reads of like length (in the order they come without sort, as streams
    need), dealt to all cores, so many tasks each; null reads are dropped. each: the first column is the read's id and the others follow from its string,
    so that equal strings of a batch are solved once. A worker keeps the last graph that it has unpacked."""
    csr = to_csr(g)
    lanes = max(1, min(lanes, cells // max(len(csr), 1)))
    context = reads.sparkSession.sparkContext
    shared, name = context.broadcast(pickle.dumps(csr, 5)), uuid.uuid4().hex

    def run(stream):
        for batch in stream:
            if name not in _graphs:
                _graphs.clear()
                _graphs[name] = pickle.loads(shared.value)
            ids, seqs = batch.column("read_id").to_pylist(), batch.column("seq").to_pylist()
            number = {s: k for k, s in enumerate(dict.fromkeys(seqs))} if each else {}
            if len(number) in (0, len(seqs)):
                for lo in range(0, len(seqs), lanes):
                    columns = kernel(_graphs[name], ids[lo : lo + lanes], seqs[lo : lo + lanes])
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types)], names)
                continue
            own, distinct = np.array([number[s] for s in seqs]), list(number)
            for lo in range(0, len(distinct), lanes):
                part = distinct[lo : lo + lanes]
                columns = [pa.array(c, t) for c, t in zip(kernel(_graphs[name], list(range(len(part))), part), types)]
                for read, row in _repeated(columns[0].to_numpy(), own - lo, len(part)):
                    yield pa.RecordBatch.from_arrays([batch.column("read_id").take(read), *(c.take(row) for c in columns[1:])], names)

    r = reads.where("seq IS NOT NULL").select(F.col("read_id").cast("long").alias("read_id"), "seq")
    if sort:
        # dealt by a hash of its own: where rows lie by seq already, Spark drops a repartition by seq and may then make one task of all
        r = r.repartition(context.defaultParallelism * tasks, F.xxhash64("seq")).sortWithinPartitions(F.length("seq"), "seq")
    return r.mapInArrow(run, out_schema)


def _repeated(index: np.ndarray, own: np.ndarray, size: int):
    """(reads, rows) in parts of about MOST_ROWS: the rows of every read, those whose index is the number of its string."""
    count = np.bincount(index, minlength=size)
    order, first = np.argsort(index, kind="stable"), np.cumsum(count) - count
    read = np.flatnonzero((own >= 0) & (own < size))
    n = count[own[read]]
    part = (np.cumsum(n) - n) // MOST_ROWS
    for k in range(int(part[-1]) + 1 if len(part) else 0):
        some = part == k
        m = n[some]
        if m.sum():
            at = np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m) + np.repeat(first[own[read[some]]], m)
            yield pa.array(np.repeat(read[some], m)), pa.array(order[at])


def _scores_kernel(rows):
    def kernel(graph, ids, seqs):
        out = rows(graph, seqs)
        n = len(graph)
        return [np.repeat(np.array(ids, np.int64), n), np.tile(graph.ids, len(ids)), out.T.ravel().astype(np.int32)]

    return kernel


_SCORES = (schema.SCORES, ["read_id", "node_id", "score"], [pa.int64(), pa.int64(), pa.int32()])
_BEST = (schema.BEST, ["read_id", "score", "node_id"], [pa.int64(), pa.int32(), pa.int64()])

#: Methods that give the last row of all nodes for one read at a time; cellwise takes mismatch and gap as costs.
ONE_READ = {
    "whole": solve.whole_columns,
    "cellwise": cell.two_sweep,
    "dag_cells": cell.dag_cells,
    "unrolled": cell.unrolled_rows,
    "feedback": cell.feedback_rows,
    "fixpoint": cell.fixpoint,
}


#: Methods that give it for a batch of reads; cell_lanes and dijkstra take mismatch and gap, affine mismatch, opening and extending.
ALL_READS = {"word": solve.last_rows, "cell_lanes": cell.two_sweep_lanes, "affine": rows_of_cells.affine_rows, "dijkstra": rows_of_cells.dijkstra_rows}


def _rows(method: str, options: dict):
    if method in ALL_READS:
        return lambda g, seqs: ALL_READS[method](g, seqs, **options)
    one = ONE_READ[method]
    return lambda g, seqs: np.stack([one(g, s, **options).astype(np.int32) if s else np.zeros(len(g), np.int32) for s in seqs], 1) if len(g) else np.zeros((0, len(seqs)), np.int32)


def align_scores(g: SequenceGraph, reads: DataFrame, method: str = "word", **options) -> DataFrame:
    """Least edit distance of every read to a path ending at every node. method: 'word' (options of kernels.solve.last_rows), or one
    of ALL_READS and ONE_READ. An empty read has distance 0 everywhere, an empty graph no rows."""
    s, names, types = _SCORES
    return on_reads(g, reads, _scores_kernel(_rows(method, options)), s, names, types)


def align_best(g: SequenceGraph, reads: DataFrame, method: str = "word", max_distance: int | None = None, sort: bool = True, tasks: int = 1, spelled_first: bool = False, **options) -> DataFrame:
    """Best score and its smallest node per read, without a row for each node. Beyond max_distance score and node are null. tasks: of
    each core, several where few reads of different lengths take long. spelled_first, under positive costs: reads are looked up among
    the strings of all paths, where nothing can be better than 0; the method takes all others. It pays where many are spelled."""
    rows = _rows(method, options | ({"max_distance": max_distance} if method == "word" and max_distance is not None else {}))

    def kernel(graph, ids, seqs):
        if not len(graph):
            return [[], [], []]
        if spelled_first:
            at, score = spelled.smallest_ends(graph, seqs), np.zeros(len(seqs), np.int64)
            others, part = np.flatnonzero(at < 0).tolist(), max(1, min(LANES, CELLS // len(graph)))
            for lo in range(0, len(others), part):
                some = others[lo : lo + part]
                out = rows(graph, [seqs[k] for k in some])
                at[some], score[some] = out.argmin(0), out.min(0)
            score = score.tolist()
        else:
            out = rows(graph, seqs)
            at = out.argmin(0)
            score = out[at, np.arange(len(seqs))].tolist()
        over = [max_distance is not None and s > max_distance for s in score]
        return [ids, [None if o else s for s, o in zip(score, over)], [None if o else int(graph.ids[v]) for v, o in zip(at.tolist(), over)]]

    s, names, types = _BEST
    whole = {"lanes": SPELLED_LANES, "cells": SPELLED_LANES * CELLS} if spelled_first else {}
    return on_reads(g, reads, kernel, s, names, types, sort=sort, tasks=tasks, **whole)


def heuristic_gap(g: SequenceGraph, reads: DataFrame, k: int = 8) -> DataFrame:
    """(read_id, score, found): the optimum and what the greedy seed mapper finds, null without a seed."""

    def kernel(graph, ids, seqs):
        if not len(graph):
            return [[], [], []]
        return [ids, solve.last_rows(graph, seqs).min(0), [cell.greedy_seed(graph, s, k) for s in seqs]]

    return on_reads(g, reads, kernel, "read_id long, score int, found int", ["read_id", "score", "found"], [pa.int64(), pa.int32(), pa.int32()])


def best(scores: DataFrame) -> DataFrame:
    """Best of given scores, ties by the smallest node."""
    m = scores.groupBy("read_id").agg(F.min(F.struct("score", "node_id")).alias("m"))
    return m.select("read_id", "m.score", "m.node_id")


def best_ends(g: SequenceGraph, reads: DataFrame, k: int, method: str = "word", **options) -> DataFrame:
    """(read_id, node_id, score, rank) of the k best ends of each read, ties by the smallest node, chosen where the scores are: no row
    for each node travels."""
    rows = _rows(method, options)

    def kernel(graph, ids, seqs):
        if not len(graph):
            return [[]] * 4
        out, n = rows(graph, seqs), min(k, len(graph))
        keys = out.astype(np.int64) * len(graph) + np.arange(len(graph))[:, None]
        best = np.sort(np.partition(keys, n - 1, axis=0)[:n], axis=0)
        return [np.repeat(np.array(ids, np.int64), n), graph.ids[best % len(graph)].T.ravel(), (best // len(graph)).T.ravel().astype(np.int32), np.tile(np.arange(1, n + 1, dtype=np.int32), len(ids))]

    return on_reads(g, reads, kernel, "read_id long, node_id long, score int, rank int", ["read_id", "node_id", "score", "rank"], [pa.int64(), pa.int64(), pa.int32(), pa.int32()])


def topk_ends(scores: DataFrame, k: int) -> DataFrame:
    """(read_id, node_id, score, rank) of the k best ends of each read."""
    from pyspark.sql import Window

    w = Window.partitionBy("read_id").orderBy("score", "node_id")
    return scores.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def align(g: SequenceGraph, reads: DataFrame, **options) -> DataFrame:
    """Best alignment of every read: path, spelled string and operations (= X I D)."""

    def kernel(graph, ids, seqs):
        rows = []
        if len(graph):
            for i, s in zip(ids, seqs):
                score, end, ops = solve.align(graph, s, **options)
                path = [v for op, v, _ in ops if op != "I"]
                kinds = "".join(op for op, _, _ in ops)
                rows.append((i, score, int(graph.ids[end]), [int(graph.ids[v]) for v in path], "".join(graph.labels[v] for v in path), kinds, *(kinds.count(k) for k in "=XID")))
        return list(zip(*rows)) if rows else [[]] * 10

    names = [c.strip().split(" ")[0] for c in schema.ALIGNED.split(", ")]
    types = [pa.int64(), pa.int32(), pa.int64(), pa.list_(pa.int64()), pa.string(), pa.string(), *[pa.int32()] * 4]
    return on_reads(g, reads, kernel, schema.ALIGNED, names, types)


def counters(g: SequenceGraph, reads: DataFrame, **options) -> DataFrame:
    """Work done for each read on its own: queue pops, edge steps, merges, words, cells, most pops of a node in a slice."""

    def kernel(graph, ids, seqs):
        rows = []
        for i, s in zip(ids, seqs):
            c = solve.Counters()
            solve.last_rows(graph, [s], counters=c, **options)
            rows.append((i, c.pops, c.edge_steps, c.merges, c.words, c.cells, c.most_pops))
        return list(zip(*rows)) if rows else [[]] * 7

    names = [c.strip().split(" ")[0] for c in schema.COUNTERS.split(", ")]
    return on_reads(g, reads, kernel, schema.COUNTERS, names, [pa.int64()] * 7)


def batch_counters(g: SequenceGraph, reads: DataFrame, **options) -> DataFrame:
    """Work done for batches of reads together, a row a batch under its first read's id: the columns of counters(), and live, the
    most nodes whose columns were in memory at once (the width of the frontier on acyclic graphs)."""

    def kernel(graph, ids, seqs):
        c = solve.Counters()
        solve.last_rows(graph, seqs, counters=c, **options)
        return [[x] for x in (ids[0], c.pops, c.edge_steps, c.merges, c.words, c.cells, c.most_pops, c.live)]

    wanted = schema.COUNTERS + ", live long"
    names = [c.strip().split(" ")[0] for c in wanted.split(", ")]
    return on_reads(g, reads, kernel, wanted, names, [pa.int64()] * 8, each=False)


def columns_computed(g: SequenceGraph, reads: DataFrame, form: str) -> DataFrame:
    """(read_id, pops, words) of batch_counters() in the form 'lanes' or 'whole': counted without scores, which is much faster."""

    def kernel(graph, ids, seqs):
        return [[x] for x in (ids[0], *solve.columns_computed(graph, seqs, form))]

    return on_reads(g, reads, kernel, "read_id long, pops long, words long", ["read_id", "pops", "words"], [pa.int64()] * 3, each=False)


def exact_ends(g: SequenceGraph, reads: DataFrame, mode: str = "auto") -> DataFrame:
    """(read_id, node_id) where a path that spells the whole read ends. Empty reads have none."""

    def kernel(graph, ids, seqs):
        rows = []
        for i, s in zip(ids, seqs):
            if s:
                states = solve.exact_states(graph, s, mode) if mode != "frontier" else None
                ends = solve.exact_ends_frontier(graph, s) if states is None else [v for v, x in enumerate(states) if x >> (len(s) - 1) & 1]
                rows += [(i, int(graph.ids[v])) for v in ends]
        return list(zip(*rows)) if rows else [[], []]

    return on_reads(g, reads, kernel, "read_id long, node_id long", ["read_id", "node_id"], [pa.int64(), pa.int64()])


def exact_none(g: SequenceGraph, reads: DataFrame) -> DataFrame:
    """Reads that no path spells."""
    return reads.join(exact_ends(g, reads).select("read_id").distinct(), "read_id", "left_anti")


def exact_path_count(g: SequenceGraph, reads: DataFrame) -> DataFrame:
    """(read_id, n_paths) of paths that spell the whole read, 0 included."""

    def kernel(graph, ids, seqs):
        return [ids, [min(sum(solve.path_counts(graph, s)), (1 << 63) - 1) for s in seqs]]

    return on_reads(g, reads, kernel, "read_id long, n_paths long", ["read_id", "n_paths"], [pa.int64(), pa.int64()])


def exact_paths(g: SequenceGraph, reads: DataFrame, limit: int | None = None) -> DataFrame:
    """(read_id, path) of all matching paths of each read (there may be exponentially many), smallest node ids first; at most limit
    of each where it is given."""

    def kernel(graph, ids, seqs):
        rows = []
        for i, s in zip(ids, seqs):
            if not s:
                continue
            states = solve.exact_states(graph, s)
            found = []
            # backwards through set bits, so that no branch dies
            work = [[v] for v in range(len(graph) - 1, -1, -1) if states[v] >> (len(s) - 1) & 1]
            while work and (limit is None or len(found) < limit):
                p = work.pop()
                k = len(s) - len(p)
                if not k:
                    found.append(p[::-1])
                    continue
                work += [[*p, t] for t in sorted(graph.tails[p[-1]], reverse=True) if states[t] >> (k - 1) & 1]
            rows += [(i, [int(graph.ids[v]) for v in p]) for p in found]
        return list(zip(*rows)) if rows else [[], []]

    return on_reads(g, reads, kernel, "read_id long, path array<long>", ["read_id", "path"], [pa.int64(), pa.list_(pa.int64())])


def agreement(g: SequenceGraph, reads: DataFrame, methods: dict[str, dict]) -> DataFrame:
    """(method, n_reads, n_equal): reads whose best score equals that of the first method."""
    frames = [align_best(g, reads, **options).select("read_id", F.lit(name).alias("method"), "score") for name, options in methods.items()]
    first = next(iter(methods))
    every = frames[0]
    for f in frames[1:]:
        every = every.unionByName(f)
    base = F.min(F.when(F.col("method") == first, F.col("score")))
    per = every.groupBy("read_id").agg(base.alias("base"), F.collect_list(F.struct("method", "score")).alias("m"))
    per = per.select("read_id", "base", F.explode("m").alias("m")).select("m.method", (F.col("m.score") == F.col("base")).alias("same"))
    return per.groupBy("method").agg(F.count("*").alias("n_reads"), F.sum(F.col("same").cast("long")).alias("n_equal"))
