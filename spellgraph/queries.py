"""The registered queries of the engine's own operators, over whole tables, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spellgraph import workloads
from spellgraph.functions import bits
from spellgraph.functions.alphabet import EVENT_CODES, FOUR, LETTERS, TYPE_CODES, coded, fold4, fold_text, revcomp
from spellgraph.operators import alignment, compiled, graphs, linear, reads, topology
from spellgraph.plans import planner, relational
from spellgraph.schema import SequenceGraph
from spellgraph.session import materialize
from spellgraph.sources.tables import load

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    """Registers a query under a name, with the SQL that gives the same rows."""

    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


# ---- inputs ----

#: SQL of the inputs below, for use in WITH lists.
FOLD = "regexp_replace(lower(text), '[^a-z]+', ' ', 'g')"
FOLD4 = f"translate({FOLD}, '{LETTERS}', '{FOUR}')"
CODE = "CASE event_type " + " ".join(f"WHEN '{k}' THEN '{v}'" for k, v in EVENT_CODES.items()) + " END"
USERS = f"users AS (SELECT user_id AS id, string_agg({CODE}, '' ORDER BY ts, event_id) AS seq FROM events GROUP BY user_id)"
DAYS = f"days AS (SELECT DISTINCT seq FROM (SELECT string_agg({CODE}, '' ORDER BY ts, event_id) AS seq FROM events GROUP BY user_id, date_trunc('day', ts)))"
EVENTS_ABC = "cepsv"


def _joined(rows: DataFrame, keys: list[str], order: list[str], ch: str, out: str) -> DataFrame:
    """One string for each key: ch in order."""
    g = rows.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct(*order, ch))).alias("x"))
    return g.select(*keys, F.array_join(F.col("x")[ch], "").alias(out))


def user_strings(spark: SparkSession, sf: str) -> DataFrame:
    """(id, seq): every user's events as letters in time order."""
    e = load(spark, sf, "events").withColumn("code", coded(F.col("event_type"), EVENT_CODES))
    return _joined(e, ["user_id"], ["ts", "event_id"], "code", "seq").withColumnRenamed("user_id", "id")


def day_strings(spark: SparkSession, sf: str) -> DataFrame:
    """(seq): the distinct strings of a user's events of a day."""
    e = load(spark, sf, "events").withColumn("code", coded(F.col("event_type"), EVENT_CODES)).withColumn("day", F.date_trunc("day", "ts"))
    return _joined(e, ["user_id", "day"], ["ts", "event_id"], "code", "seq").select("seq").distinct()


def numbered(df: DataFrame) -> DataFrame:
    """(read_id, seq) with 60 bits of the string's digest as id: the same in any engine, for strings of any length."""
    return df.select(F.conv(F.substring(F.md5(F.col("seq").cast("binary")), 1, 15), 16, 10).cast("long").alias("read_id"), "seq")


DAY_READS = f"{DAYS}, reads AS (SELECT ('0x' || substr(md5(seq), 1, 15))::BIGINT AS read_id, seq FROM days)"


def event_graph(spark: SparkSession, sf: str, k: int = 5, min_count: int = 7) -> SequenceGraph:
    g = graphs.tangle(user_strings(spark, sf), k, min_count, EVENTS_ABC, keep=True)
    return SequenceGraph(materialize(g.nodes, "nodes"), materialize(g.edges.distinct(), "edges"))


def _event_graph_sql(k: int = 5, least: int = 7) -> str:
    number = lambda col: " + ".join(f"(strpos('{EVENTS_ABC}', substr({col}, {i + 1}, 1)) - 1) * {5 ** (k - 1 - i)}" for i in range(k))
    return f"""{USERS}, kmers AS (
  SELECT kmer, count(*) AS n FROM (SELECT unnest(list_transform(range(1, length(seq) - {k - 2}), lambda i: substr(seq, i, {k}))) AS kmer FROM users WHERE length(seq) >= {k}) GROUP BY kmer HAVING count(*) >= {least}
), links AS (SELECT a.kmer AS a, b.kmer AS b FROM kmers a JOIN kmers b ON substr(a.kmer, 2) = left(b.kmer, {k - 1})
), coded AS (SELECT kmer, ({number('kmer')})::BIGINT * {k} AS code FROM kmers
), chain AS (SELECT code, unnest(range(1, {k})) AS j, kmer FROM coded WHERE kmer NOT IN (SELECT a FROM links)
), nodes AS (SELECT code AS node_id, left(kmer, 1) AS label FROM coded UNION ALL SELECT code + j, substr(kmer, j + 1, 1) FROM chain
), edges AS (SELECT DISTINCT x.code AS src, y.code AS dst FROM links JOIN coded x ON x.kmer = a JOIN coded y ON y.kmer = b UNION ALL SELECT code + j - 1, code + j FROM chain)"""


EVENT_GRAPH = _event_graph_sql()

#: Least distances row by row: diagonal and vertical terms from the row above and the virtual start, then the least over all nodes
#: from which a path leads here, by its length.
SCORES = """hops(u, v, d) AS (SELECT node_id, node_id, 0 FROM nodes UNION SELECT u, dst, d + 1 FROM hops JOIN edges ON src = v WHERE d < (SELECT max(length(seq)) FROM reads)
), far AS MATERIALIZED (SELECT u, v, min(d) AS d FROM hops GROUP BY ALL
), cells(read_id, node_id, r, c) AS (SELECT read_id, node_id, 0, 0 FROM reads, nodes
  UNION ALL SELECT b.read_id, h.v, b.r, min(b.c + h.d) FROM (
    SELECT read_id, node_id, r, min(c) AS c FROM (
      SELECT s.read_id, n.node_id, s.r + 1 AS r, unnest([s.c + 1, s.r + (label <> substr(seq, s.r + 1, 1))::INT]) AS c FROM cells s JOIN reads q USING (read_id) JOIN nodes n USING (node_id) WHERE s.r < length(seq)
      UNION ALL SELECT s.read_id, n.node_id, s.r + 1, s.c + (label <> substr(seq, s.r + 1, 1))::INT FROM cells s JOIN edges e ON e.src = s.node_id JOIN nodes n ON n.node_id = e.dst JOIN reads q ON q.read_id = s.read_id WHERE s.r < length(seq)
    ) GROUP BY ALL) b JOIN far h ON h.u = b.node_id GROUP BY ALL
), scores AS (SELECT read_id, node_id::BIGINT AS node_id, c::INT AS score FROM cells JOIN reads USING (read_id) WHERE r = length(seq))"""

# ---- folding and bit masks ----


@query("fold_alphabet", f"SELECT doc_id, {FOLD} AS folded, {FOLD4} AS four FROM documents")
def _fold(spark, sf):
    return load(spark, sf, "documents").select("doc_id", fold_text("text").alias("folded"), fold4("text").alias("four"))


@query("reverse_complement", f"SELECT doc_id, reverse(translate({FOLD4}, 'ACGT', 'TGCA')) AS rc FROM documents")
def _rc(spark, sf):
    return load(spark, sf, "documents").select("doc_id", revcomp(fold4("text")).alias("rc"))


@query("pattern_masks", f"SELECT item_id AS read_id, ((i - 1) // 32)::INT AS slice, substr(t, i, 1) AS ch, bit_or(1::BIGINT << ((i - 1) % 32)::INT) AS mask FROM (SELECT item_id, {FOLD} AS t FROM benchmark), LATERAL (SELECT unnest(range(1, length(t) + 1)) AS i) GROUP BY ALL")
def _masks(spark, sf):
    return bits.pattern_masks(load(spark, sf, "benchmark").select(F.col("item_id").alias("read_id"), fold_text("text").alias("seq")))


STEPS = f"steps AS (SELECT item_id, i::INT AS row, CASE WHEN substr(t, i, 1) IN ('a', 'e', 'i', 'o', 'u') THEN 1 WHEN substr(t, i, 1) = ' ' THEN -1 ELSE 0 END AS step FROM (SELECT item_id, {FOLD} AS t FROM benchmark), LATERAL (SELECT unnest(range(1, length(t) + 1)) AS i))"


def _steps(spark, sf):
    c = graphs.chars(load(spark, sf, "benchmark").select(F.col("item_id").alias("id"), fold_text("text").alias("text")))
    step = F.when(F.col("ch").isin(*"aeiou"), 1).when(F.col("ch") == " ", -1).otherwise(0)
    return c.select(F.col("id").alias("item_id"), (F.col("pos") + 1).cast("int").alias("row"), step.alias("step"))


@query("column_codec", f"WITH {STEPS} SELECT item_id, row, sum(step) OVER (PARTITION BY item_id ORDER BY row)::INT AS score FROM steps")
def _codec(spark, sf):
    return bits.unpack(bits.pack(_steps(spark, sf), ["item_id"]), ["item_id"])


ALL_PAIRS = f"""{STEPS}, v AS (SELECT item_id, row, sum(step) OVER (PARTITION BY item_id ORDER BY row)::INT AS score FROM steps UNION ALL SELECT DISTINCT item_id, 0, 0 FROM steps
), lengths AS (SELECT item_id, max(row) AS n FROM v GROUP BY item_id
), pairs AS (SELECT item_id, s::INT AS slice FROM lengths, LATERAL (SELECT unnest(range(0, (n - 1) // 30)) AS s)
), beside AS (SELECT item_id, slice, (t.row - 30 * slice)::INT AS row, t.score AS a, u.score AS b
  FROM pairs JOIN v t USING (item_id) JOIN v u USING (item_id) WHERE t.row BETWEEN 30 * slice AND 30 * slice + 30 AND u.row = t.row + 30)"""


def _slice_pairs(spark, sf):
    """(item_id, slice, later, before, vp, vn, height): every slice of 30 rows beside the next one; both as high as the lower one."""
    p = bits.pack(_steps(spark, sf), ["item_id"], 30).withColumn("height", F.col("last") - F.col("slice") * 30)
    side = lambda later: p.select("item_id", (F.col("slice") - later).alias("slice"), F.lit(later).alias("later"), "before", "vp", "vn", "height")
    own = Window.partitionBy("item_id", "slice")
    pairs = side(0).union(side(1)).withColumn("n", F.count("*").over(own)).withColumn("height", F.min("height").over(own)).where("n = 2")
    below = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("height").cast("int")) - 1
    return pairs.select("item_id", "slice", "later", "before", F.col("vp").bitwiseAND(below).alias("vp"), F.col("vn").bitwiseAND(below).alias("vn"), "height")


@query("merge_columns", f"WITH {ALL_PAIRS} SELECT item_id, slice, row, least(a, b)::INT AS score FROM beside")
def _merge_all(spark, sf):
    merged = relational.merge_columns(_slice_pairs(spark, sf), ["item_id", "slice", "height"], 30)
    return merged.where("row <= height").select("item_id", "slice", "row", "score")


@query("changed_min", f"WITH {ALL_PAIRS} SELECT item_id, slice, min(b) AS low FROM beside WHERE b < a AND row > 0 GROUP BY ALL")
def _changed_all(spark, sf):
    import numpy as np
    import pyarrow as pa

    from spellgraph.kernels import word

    pick = lambda s, c: F.max(F.when(F.col("later") == s, F.col(c))).alias(f"{c}{s}")
    both = _slice_pairs(spark, sf).groupBy("item_id", "slice").agg(*(pick(s, c) for s in (0, 1) for c in ("before", "vp", "vn")))

    def run(stream):
        for batch in stream:
            old, new = (tuple(batch.column(f"{c}{s}").to_numpy().astype(t) for c, t in (("before", np.int32), ("vp", np.uint64), ("vn", np.uint64))) for s in (0, 1))
            low = word.changed_min(old, word.merge_min(old, new, 30, "chunked"), 30, "local_minima")
            keep = pa.array(low != word.NEVER)
            yield pa.RecordBatch.from_arrays([batch.column("item_id").filter(keep), batch.column("slice").filter(keep), pa.array(low, pa.int32()).filter(keep)], ["item_id", "slice", "low"])

    return both.mapInArrow(run, "item_id long, slice int, low int")


# ---- graphs ----

CHARS = f"c AS (SELECT item_id AS id, i - 1 AS pos, substr(t, i, 1) AS ch, length(t) AS n FROM (SELECT item_id, {FOLD} AS t FROM benchmark), LATERAL (SELECT unnest(range(1, length(t) + 1)) AS i))"
NEXT = f"translate(ch, '{LETTERS}', '{LETTERS[1:] + LETTERS[:1]}')"
DRAWN = "pos > 0 AND pos < n - 1 AND ((id % 1048576) * 7919 + pos * 104729 + 217) % 1000003 % 10 = 0"
NODE, SPAN_ALT = "id * 4294967296 + pos", "2147483648"
LINEAR_SQL = f"nodes AS (SELECT {NODE} AS node_id, ch AS label FROM c), edges AS (SELECT {NODE} - 1 AS src, {NODE} AS dst FROM c WHERE pos > 0)"
SNP_SQL = f"""nodes AS (SELECT {NODE} AS node_id, ch AS label FROM c UNION ALL SELECT {NODE} + {SPAN_ALT}, {NEXT} FROM c WHERE {DRAWN}),
edges AS (SELECT {NODE} - 1 AS src, {NODE} AS dst FROM c WHERE pos > 0 UNION ALL SELECT {NODE} - 1, {NODE} + {SPAN_ALT} FROM c WHERE {DRAWN} UNION ALL SELECT {NODE} + {SPAN_ALT}, {NODE} + 1 FROM c WHERE {DRAWN})"""
TWO_SQL = f"""nodes AS (SELECT {NODE} AS node_id, ch AS label FROM c UNION ALL SELECT {NODE} + {SPAN_ALT}, {NEXT} FROM c),
edges AS (SELECT {NODE} - 1 + a * {SPAN_ALT} AS src, {NODE} + b * {SPAN_ALT} AS dst FROM c, (VALUES (0), (1)) x(a), (VALUES (0), (1)) y(b) WHERE pos > 0)"""
EDGE_ROWS = "SELECT src::BIGINT AS src, dst::BIGINT AS dst, x.label AS src_label, y.label AS dst_label FROM edges JOIN nodes x ON x.node_id = src JOIN nodes y ON y.node_id = dst"


def _texts(spark, sf):
    return load(spark, sf, "benchmark").select(F.col("item_id").alias("id"), fold_text("text").alias("text"))


def _edge_rows(g: SequenceGraph) -> DataFrame:
    a = g.nodes.select(F.col("node_id").alias("src"), F.col("label").alias("src_label"))
    b = g.nodes.select(F.col("node_id").alias("dst"), F.col("label").alias("dst_label"))
    return g.edges.join(a, "src").join(b, "dst").select("src", "dst", "src_label", "dst_label")


@query("graph_linear", f"WITH {CHARS}, {LINEAR_SQL} {EDGE_ROWS}")
def _linear(spark, sf):
    return _edge_rows(graphs.linear(_texts(spark, sf)))


@query("graph_snp", f"WITH {CHARS}, {SNP_SQL} {EDGE_ROWS}")
def _snp(spark, sf):
    return _edge_rows(graphs.snp(_texts(spark, sf)))


@query("graph_twopath", f"WITH {CHARS}, {TWO_SQL} {EDGE_ROWS}")
def _twopath(spark, sf):
    return _edge_rows(graphs.twopath(_texts(spark, sf)))


@query("graph_both_strands", f"WITH {CHARS}, {SNP_SQL} {EDGE_ROWS} UNION ALL SELECT -1 - dst::BIGINT, -1 - src::BIGINT, translate(y.label, '{LETTERS}', '{LETTERS[::-1]}'), translate(x.label, '{LETTERS}', '{LETTERS[::-1]}') FROM edges JOIN nodes x ON x.node_id = src JOIN nodes y ON y.node_id = dst")
def _strands(spark, sf):
    return _edge_rows(graphs.both_strands(graphs.snp(_texts(spark, sf))))


ALL_CHARS = f"c AS (SELECT doc_id AS id, i - 1 AS pos, length(t) AS n FROM (SELECT doc_id, {FOLD} AS t FROM documents), LATERAL (SELECT unnest(range(1, length(t) + 1)) AS i))"


@query("graph_sizes", f"""WITH {ALL_CHARS}, m AS (SELECT count(*) AS n, sum((pos > 0)::INT) AS e, sum(({DRAWN})::INT) AS alt FROM c)
SELECT 'linear' AS graph, n::BIGINT AS nodes, e::BIGINT AS edges FROM m UNION ALL SELECT 'snp', (n + alt)::BIGINT, (e + 2 * alt)::BIGINT FROM m UNION ALL SELECT 'twopath', (2 * n)::BIGINT, (4 * e)::BIGINT FROM m""")
def _sizes(spark, sf):
    t = load(spark, sf, "documents").select(F.col("doc_id").alias("id"), fold_text("text").alias("text"))
    parts = []
    for name, g in (("linear", graphs.linear(t)), ("snp", graphs.snp(t)), ("twopath", graphs.twopath(t))):
        n, e = g.nodes.agg(F.count("*").alias("nodes")), g.edges.agg(F.count("*").alias("edges"))
        parts.append(n.crossJoin(F.broadcast(e)).select(F.lit(name).alias("graph"), "nodes", "edges"))  # one row each
    return parts[0].union(parts[1]).union(parts[2])


KMERS31 = f"k AS (SELECT kmer, count(*) AS n FROM (SELECT unnest(list_transform(range(1, length(t) - 29), lambda i: substr(t, i, 31))) AS kmer FROM (SELECT {FOLD4} AS t FROM documents) WHERE length(t) >= 31) GROUP BY kmer HAVING count(*) >= 7)"


def _documents4(spark, sf):
    return load(spark, sf, "documents").select(fold4("text").alias("seq"))


@query("kmers_solid", f"WITH {KMERS31} SELECT * FROM k")
def _kmers(spark, sf):
    return graphs.kmers(_documents4(spark, sf), 31, 7)


@query("debruijn_edges", f"WITH {KMERS31} SELECT a.kmer AS a, b.kmer AS b FROM k a JOIN k b ON substr(a.kmer, 2) = left(b.kmer, 30)")
def _debruijn(spark, sf):
    return graphs.debruijn(materialize(graphs.kmers(_documents4(spark, sf), 31, 7), "kmers"))


@query("graph_tangle", f"WITH {EVENT_GRAPH} {EDGE_ROWS}")
def _tangle(spark, sf):
    return _edge_rows(event_graph(spark, sf))


@query("graph_unitigs")
def _unitigs(spark, sf):
    k = materialize(graphs.kmers(_documents4(spark, sf), 31, 7), "kmers")
    u = materialize(graphs.unitigs(k), "runs")
    return graphs.trim_overlaps(u, k, 31)


@query("graph_events", f"WITH e AS (SELECT strpos('{EVENTS_ABC}', {CODE})::BIGINT AS a, lead(strpos('{EVENTS_ABC}', {CODE})::BIGINT) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS b FROM events) SELECT DISTINCT a AS src, b AS dst, substr('{EVENTS_ABC}', a, 1) AS src_label, substr('{EVENTS_ABC}', b, 1) AS dst_label FROM e WHERE b IS NOT NULL")
def _events(spark, sf):
    code = coded(F.col("event_type"), EVENT_CODES)
    e = load(spark, sf, "events").withColumn("node", F.call_function("locate", code, F.lit(EVENTS_ABC)))
    return _edge_rows(graphs.succession(e, "user_id", ["ts", "event_id"], "node", code))


ITEM_EDGES = "edges AS (SELECT DISTINCT src, dst FROM (SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS dst FROM lineitem) WHERE dst IS NOT NULL)"


def _item_graph(spark, sf) -> SequenceGraph:
    parts = load(spark, sf, "part").select(F.col("p_partkey").alias("node_id"), coded(F.col("p_type"), TYPE_CODES).alias("label"))
    g = graphs.succession(load(spark, sf, "lineitem"), "l_orderkey", ["l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"], "l_partkey", F.lit(""))
    return SequenceGraph(parts, g.edges)


@query("graph_items", f"WITH {ITEM_EDGES} SELECT * FROM edges")
def _items(spark, sf):
    return _item_graph(spark, sf).edges


@query("degrees", f"WITH {ITEM_EDGES} SELECT p_partkey AS node_id, (SELECT count(*) FROM edges WHERE dst = p_partkey) AS n_in, (SELECT count(*) FROM edges WHERE src = p_partkey) AS n_out FROM part")
def _degrees(spark, sf):
    return topology.degrees(_item_graph(spark, sf))


@query("merge_isolated", f"WITH o AS (SELECT DISTINCT o_custkey AS k FROM orders), p AS (SELECT c_custkey AS node_id, left(c_mktsegment, 1) AS label, k IS NOT NULL AS linked FROM customer LEFT JOIN o ON k = c_custkey) SELECT node_id, CASE WHEN linked THEN node_id ELSE min(node_id) FILTER (NOT linked) OVER (PARTITION BY label) END AS kept_id FROM p")
def _isolated(spark, sf):
    nodes = load(spark, sf, "customer").select(F.col("c_custkey").alias("node_id"), F.substring("c_mktsegment", 1, 1).alias("label"))
    loops = load(spark, sf, "orders").select(F.col("o_custkey").alias("src"), F.col("o_custkey").alias("dst")).distinct()
    return graphs.merge_isolated(SequenceGraph(nodes, loops))[1]


@query("graph_msa", f"WITH {USERS}, m AS (SELECT id, i, i * 5 + strpos('{EVENTS_ABC}', substr(seq, i, 1)) - 1 AS node FROM users, LATERAL (SELECT unnest(range(1, length(seq) + 1)) AS i)) SELECT DISTINCT a.node::BIGINT AS src, b.node::BIGINT AS dst FROM m a JOIN m b ON a.id = b.id AND b.i = a.i + 1")
def _msa(spark, sf):
    c = graphs.chars(user_strings(spark, sf), "id", "seq")
    return graphs.from_msa(c.select(F.col("id").alias("seq_id"), (F.col("pos") + 1).alias("col"), "ch"), EVENTS_ABC).edges


@query("graph_components", f"WITH RECURSIVE {ITEM_EDGES}, ways AS (SELECT src AS a, dst AS b FROM edges UNION SELECT dst, src FROM edges), r(a, low) AS (SELECT p_partkey, p_partkey FROM part UNION SELECT ways.b, low FROM r JOIN ways USING (a) WHERE low < ways.b) SELECT a AS node_id, min(low) AS component FROM r GROUP BY a")
def _components(spark, sf):
    return topology.components(_item_graph(spark, sf))


# ---- exact matching ----


@query("shift_and_linear", "SELECT item_id, doc_id, (strpos(d.text, b.text) + length(b.text) - 1)::BIGINT AS first_end FROM documents d JOIN benchmark b ON contains(d.text, b.text) WHERE b.text <> ''")
def _shift_and(spark, sf):
    patterns = [(r.item_id, r.text) for r in load(spark, sf, "benchmark").where("text IS NOT NULL").toLocalIterator()]
    return linear.shift_and(load(spark, sf, "documents"), patterns).select("item_id", "doc_id", "first_end")


PATHS = """p(read_id, node_id, r) AS (SELECT read_id, node_id, 1 FROM reads JOIN nodes ON label = left(seq, 1)
  UNION ALL SELECT p.read_id, n.node_id, r + 1 FROM p JOIN edges e ON e.src = p.node_id JOIN nodes n ON n.node_id = e.dst JOIN reads q ON q.read_id = p.read_id AND n.label = substr(q.seq, r + 1, 1)),
whole AS (SELECT p.read_id, node_id FROM p JOIN reads q ON q.read_id = p.read_id AND r = length(seq))"""


def _event_reads(spark, sf):
    return numbered(day_strings(spark, sf))


@query("exact_ends", f"WITH RECURSIVE {EVENT_GRAPH}, {DAY_READS}, {PATHS} SELECT DISTINCT read_id, node_id FROM whole")
def _ends(spark, sf):
    return alignment.exact_ends(event_graph(spark, sf), _event_reads(spark, sf))


@query("exact_none", f"WITH RECURSIVE {EVENT_GRAPH}, {DAY_READS}, {PATHS} SELECT read_id, seq FROM reads WHERE read_id NOT IN (SELECT read_id FROM whole)")
def _none(spark, sf):
    return alignment.exact_none(event_graph(spark, sf), _event_reads(spark, sf))


@query("exact_path_count", f"WITH RECURSIVE {EVENT_GRAPH}, {DAY_READS}, {PATHS} SELECT read_id, count(w.node_id)::BIGINT AS n_paths FROM reads LEFT JOIN whole w USING (read_id) GROUP BY read_id")
def _count(spark, sf):
    return alignment.exact_path_count(event_graph(spark, sf), _event_reads(spark, sf))


PATH_TEXTS = """t(read_id, node_id, r, path) AS (SELECT read_id, node_id, 1, node_id::VARCHAR FROM reads JOIN nodes ON label = left(seq, 1)
  UNION ALL SELECT t.read_id, n.node_id, r + 1, path || '>' || n.node_id FROM t JOIN edges e ON e.src = t.node_id JOIN nodes n ON n.node_id = e.dst JOIN reads q ON q.read_id = t.read_id AND n.label = substr(q.seq, r + 1, 1))"""


@query("exact_paths", f"WITH RECURSIVE {EVENT_GRAPH}, {DAY_READS}, {PATH_TEXTS} SELECT t.read_id, path FROM t JOIN reads q ON q.read_id = t.read_id AND r = length(seq)")
def _paths(spark, sf):
    return alignment.exact_paths(event_graph(spark, sf), _event_reads(spark, sf), None).select("read_id", F.array_join(F.transform("path", lambda v: v.cast("string")), ">").alias("path"))


# ---- alignment ----

NAMES = "names AS (SELECT DISTINCT n FROM (SELECT c_mktsegment AS n FROM customer UNION ALL SELECT p_type FROM part)), reads AS (SELECT row_number() OVER (ORDER BY n)::BIGINT AS read_id, lower(n) AS seq FROM names)"
NATION_CHARS = f"c AS (SELECT id, i - 1 AS pos, substr(t, i, 1) AS ch, length(t) AS n FROM (SELECT 0 AS id, (SELECT {FOLD.replace('text', 'x')} FROM (SELECT string_agg(r_name, ' ' ORDER BY r_regionkey) AS x FROM region)) AS t), LATERAL (SELECT unnest(range(1, length(t) + 1)) AS i))"
PLACE_CHARS = f"c AS (SELECT id, i - 1 AS pos, substr(t, i, 1) AS ch, length(t) AS n FROM (SELECT n_regionkey::BIGINT AS id, {FOLD.replace('text', 'x')} AS t FROM (SELECT n_regionkey, string_agg(n_name, ' ' ORDER BY n_nationkey) AS x FROM nation GROUP BY 1)), LATERAL (SELECT unnest(range(1, length(t) + 1)) AS i))"
ITEMS = f"reads AS (SELECT item_id AS read_id, {FOLD} AS seq FROM benchmark)"


def _name_reads(spark, sf):
    n = load(spark, sf, "customer").select(F.col("c_mktsegment").alias("n")).union(load(spark, sf, "part").select("p_type")).distinct()
    return n.select(F.row_number().over(Window.orderBy("n")).cast("long").alias("read_id"), F.lower("n").alias("seq"))  # a handful of names


def _region_graph(spark, sf) -> SequenceGraph:
    r = load(spark, sf, "region").agg(F.array_sort(F.collect_list(F.struct("r_regionkey", "r_name"))).alias("x"))
    t = r.select(F.lit(0).cast("long").alias("id"), fold_text(F.array_join(F.col("x.r_name"), " ")).alias("text"))
    return graphs.snp(t)


def _place_graph(spark, sf) -> SequenceGraph:
    """Alternatives on five chains, the nations of each region; about 250 nodes."""
    n = load(spark, sf, "nation").groupBy("n_regionkey").agg(F.array_sort(F.collect_list(F.struct("n_nationkey", "n_name"))).alias("x"))
    return graphs.snp(n.select(F.col("n_regionkey").cast("long").alias("id"), fold_text(F.array_join(F.col("x.n_name"), " ")).alias("text")))


def _item_reads(spark, sf):
    """The benchmark's items, all longer than a word."""
    return _texts(spark, sf).select(F.col("id").alias("read_id"), F.col("text").alias("seq"))


def _kept(g: SequenceGraph) -> SequenceGraph:
    return SequenceGraph(materialize(g.nodes, "nodes"), materialize(g.edges, "edges"))


PLACE = f"WITH RECURSIVE {PLACE_CHARS}, {SNP_SQL}, {ITEMS}, {SCORES}"
ALL = "SELECT read_id, node_id, score FROM scores"


@query("align_scores_dag", f"{PLACE} {ALL}")
def _dag(spark, sf):
    return alignment.align_scores(_place_graph(spark, sf), _item_reads(spark, sf), mode="dag")


@query("align_scores_whole", f"{PLACE} {ALL}")
def _whole(spark, sf):
    return alignment.align_scores(_place_graph(spark, sf), _item_reads(spark, sf), form="whole")


@query("align_scores_lanes", f"{PLACE} {ALL}")
def _lanes(spark, sf):
    return alignment.align_scores(_place_graph(spark, sf), _item_reads(spark, sf), form="lanes")


CYCLIC = f"WITH RECURSIVE {EVENT_GRAPH}, {DAY_READS}, {SCORES}"


def _cyclic(spark, sf, method="word", **options):
    return alignment.align_scores(event_graph(spark, sf), _event_reads(spark, sf), method, **options)


@query("align_scores_cyclic", f"{CYCLIC} {ALL}")
def _scores(spark, sf):
    return _cyclic(spark, sf, mode="cyclic")


@query("align_scores_condensed", f"{CYCLIC} {ALL}")
def _condensed(spark, sf):
    return _cyclic(spark, sf, mode="condensed", w=3, merge="chunked", changed="local_minima")


@query("align_scores_cyclic_lanes", f"{CYCLIC} {ALL}")
def _cyclic_lanes(spark, sf):
    return _cyclic(spark, sf, form="lanes")


@query("align_scores_cyclic_whole", f"{CYCLIC} {ALL}")
def _cyclic_whole(spark, sf):
    return _cyclic(spark, sf, form="whole")


@query("cellwise_scores", f"{CYCLIC} {ALL}")
def _cellwise(spark, sf):
    return _cyclic(spark, sf, "cellwise")


@query("cell_lanes_scores", f"{CYCLIC} {ALL}")
def _cell_lanes(spark, sf):
    return _cyclic(spark, sf, "cell_lanes")


@query("dijkstra_scores", f"{CYCLIC} {ALL}")
def _dijkstra(spark, sf):
    return _cyclic(spark, sf, "dijkstra")


def _costs(mismatch: int, gap: int) -> str:
    """SCORES under other costs."""
    out = SCORES.replace("s.c + 1,", f"s.c + {gap},").replace("s.r + (label <> substr(seq, s.r + 1, 1))::INT", f"s.r * {gap} + (label <> substr(seq, s.r + 1, 1))::INT * {mismatch}")
    return out.replace("s.c + (label <> substr(seq, s.r + 1, 1))::INT", f"s.c + (label <> substr(seq, s.r + 1, 1))::INT * {mismatch}").replace("min(b.c + h.d)", f"min(b.c + h.d * {gap})")


@query("general_costs", f"WITH RECURSIVE {EVENT_GRAPH}, {DAY_READS}, {_costs(3, 2)} {ALL}")
def _general(spark, sf):
    return _cyclic(spark, sf, "cell_lanes", mismatch=3, gap=2)


@query("affine_gaps", f"WITH RECURSIVE {EVENT_GRAPH}, {DAY_READS}, {_costs(1, 2)} {ALL}")
def _affine(spark, sf):
    """Affine gaps that open for nothing: linear ones."""
    return _cyclic(spark, sf, "affine", mismatch=1, opening=0, extending=2)


@query("affine_gaps_opening")
def _affine_opening(spark, sf):
    return _cyclic(spark, sf, "affine", mismatch=2, opening=3, extending=1)


@query("unrolled_scores", f"{CYCLIC} {ALL}")
def _unrolled(spark, sf):
    return _cyclic(spark, sf, "unrolled")


@query("heuristic_gap")
def _gap(spark, sf):
    """User strings: the optimum and what a greedy seed mapper finds."""
    return alignment.heuristic_gap(event_graph(spark, sf), user_strings(spark, sf).withColumnRenamed("id", "read_id"), 4)


REGEX = "c(ep|s)*v?[pe]"


@query("regex_matches", f"SELECT id AS read_id, (length(seq) > 0 AND regexp_full_match(seq, '{REGEX}'))::BOOLEAN AS is_match FROM (SELECT ('0x' || substr(md5(seq), 1, 15))::BIGINT AS id, seq FROM days)".replace("SELECT id AS", f"WITH {DAYS} SELECT id AS", 1))
def _regex(spark, sf):
    """Day strings that the pattern matches as a whole: a path of its graph from a first to a last node spells them."""
    first, last = compiled.regex_ends(REGEX)
    g, r = compiled.from_regex(spark, REGEX), _event_reads(spark, sf)
    paths = alignment.exact_paths(g, r).where(F.element_at("path", 1).isin(*first) & F.element_at("path", -1).isin(*last)).select("read_id").distinct().withColumn("is_match", F.lit(True))
    return r.select("read_id").join(paths, "read_id", "left").select("read_id", F.coalesce("is_match", F.lit(False)).alias("is_match"))


@query("regex_distance")
def _regex_distance(spark, sf):
    """Approximate matching of the pattern's substrings: distances of all day strings."""
    return alignment.align_best(compiled.from_regex(spark, REGEX), _event_reads(spark, sf))


@query("partial_order", f"WITH {USERS} SELECT id AS read_id, 0 AS score FROM users")
def _partial_order(spark, sf):
    """Users' strings of one remainder of their id by 10 are a family: its graph, grown member by member, spells each of them."""
    u = materialize(user_strings(spark, sf), "users")
    g = compiled.partial_order(u.select((F.col("id") % 10).alias("family"), F.col("id").alias("seq_id"), "seq"))
    return alignment.align_best(g, u.withColumnRenamed("id", "read_id"), spelled_first=True).select("read_id", "score")


@query("align_relational", f"WITH RECURSIVE {NATION_CHARS}, {SNP_SQL}, {NAMES}, {SCORES} {ALL}")
def _relational(spark, sf):
    return relational.align_scores(_kept(_region_graph(spark, sf)), _name_reads(spark, sf), w=12)


@query("exact_ends_relational", f"WITH RECURSIVE {NATION_CHARS}, {SNP_SQL}, {NAMES.replace('reads AS', 'few AS')}, reads AS (SELECT * FROM few UNION ALL SELECT r_regionkey + 100, lower(r_name) FROM region), {PATHS} SELECT DISTINCT read_id, node_id::BIGINT AS node_id FROM whole")
def _ends_relational(spark, sf):
    r = _name_reads(spark, sf).union(load(spark, sf, "region").select((F.col("r_regionkey") + 100).cast("long"), F.lower("r_name")))
    return relational.exact_ends(_kept(_region_graph(spark, sf)), r)


BEST_SQL = "best AS (SELECT read_id, min(score) AS score FROM scores GROUP BY read_id) SELECT read_id, score, min(node_id)::BIGINT AS node_id FROM best JOIN scores USING (read_id, score) GROUP BY ALL"


@query("align_best", f"{PLACE}, {BEST_SQL}")
def _best(spark, sf):
    return planner.align_best(_place_graph(spark, sf), _item_reads(spark, sf))


@query("align_capped", f"{PLACE}, {BEST_SQL.split(' SELECT ')[0]} SELECT read_id, CASE WHEN score <= 90 THEN score END AS score, CASE WHEN score <= 90 THEN node END AS node_id FROM (SELECT read_id, score, min(node_id)::BIGINT AS node FROM best JOIN scores USING (read_id, score) GROUP BY ALL)")
def _capped(spark, sf):
    return planner.align_best(_place_graph(spark, sf), _item_reads(spark, sf), max_distance=90)


@query("align_halo", f"{PLACE}, {BEST_SQL}")
def _halo(spark, sf):
    g, r = _place_graph(spark, sf), _item_reads(spark, sf)
    longest = r.agg(F.max(F.length("seq"))).first()[0] or 1
    return planner.align_best(_kept(g), r, plan=planner.Plan("halo", 2 * longest - 1, "a tile for each chain"), tile_nodes=graphs.SPAN)


@query("topk_ends", f"{PLACE} SELECT read_id, node_id, score, rank::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY read_id ORDER BY score, node_id) AS rank FROM scores) WHERE rank <= 3")
def _topk(spark, sf):
    return alignment.best_ends(_place_graph(spark, sf), _item_reads(spark, sf), 3)


USER_READS = f"{EVENT_GRAPH}, reads AS (SELECT id AS read_id, seq FROM users), {SCORES}"


@query("align_paths", f"WITH RECURSIVE {USER_READS}, best AS (SELECT read_id, min(score) AS score FROM scores GROUP BY read_id) SELECT read_id, score, min(node_id)::BIGINT AS node_id, score AS n_edits, length(any_value(seq))::INT AS n_read FROM best JOIN scores USING (read_id, score) JOIN reads USING (read_id) GROUP BY ALL")
def _align(spark, sf):
    """User strings against the event graph with their paths: the operations cost the score and use every character of the read."""
    a = alignment.align(event_graph(spark, sf), user_strings(spark, sf).withColumnRenamed("id", "read_id"))
    return a.select("read_id", "score", "node_id", F.expr("n_mismatch + n_ins + n_del").alias("n_edits"), F.expr("n_match + n_mismatch + n_ins").alias("n_read"))


@query("align_users", f"WITH RECURSIVE {USER_READS}, {BEST_SQL}")
def _users(spark, sf):
    return planner.align_best(event_graph(spark, sf), user_strings(spark, sf).withColumnRenamed("id", "read_id"))


@query("align_negatives")
def _negatives(spark, sf):
    """All conversation turns against the linear graph of the benchmark items."""
    c = load(spark, sf, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("read_id"), fold_text("text").alias("seq"))
    return alignment.align_best(graphs.linear(_texts(spark, sf)), c)


# ---- workloads of the experiments ----


@query("matrix_topology")
def _matrix(spark, sf):
    """Linear, SNP, two-path and k-mer graphs of the base text by short and long reads: sizes, distances, agreement."""
    return workloads.topology_table(spark, sf)


@query("matrix_family")
def _family(spark, sf):
    """Alleles of the benchmark's items: their variation graph by short and long reads."""
    family = materialize(workloads.alleles(_texts(spark, sf)), "alleles")
    g, sets = workloads.family_graph(family), workloads.family_reads(family)
    rows = [workloads.matched(g, r, "family", kind) for kind, r in sets.items()]
    return rows[0].unionByName(rows[1])


@query("matrix_assembly")
def _assembly(spark, sf):
    """Long documents against the graph of the solid 31-mers of all documents: their lengths and best distances."""
    g = workloads.assembly_graph(spark, sf)
    r = materialize(workloads.assembly_reads(spark, sf, topology.size(g)[0]), "assembly-reads")
    return alignment.align_best(g, r, tasks=4).join(r.select("read_id", F.length("seq").alias("n")), "read_id").select("read_id", "n", "score", "node_id")


@query("recalculation")
def _recalculation(spark, sf):
    """How often a node's column is computed on each graph."""
    return workloads.recalculation(spark, sf)


TAGS = "regexp_extract_all(lower(html), '<([a-z][a-z0-9]*)', 1)"
TAG_READS = f"r AS (SELECT page_id AS read_id, array_to_string(list_transform({TAGS}, lambda t: substr('{LETTERS}', (('0x' || substr(md5(t), 1, 8))::BIGINT % 26 + 1)::INT, 1)), '') AS seq FROM pages)"


@query("hypertext", f"WITH {TAG_READS}, k AS (SELECT DISTINCT unnest(list_transform(range(1, length(seq) - 1), lambda i: substr(seq, i, 3))) AS kmer FROM r WHERE length(seq) >= 3) SELECT read_id, length(seq)::INT AS n_tags, 0 AS score, (SELECT count(*) FROM k) AS n_kmers FROM r WHERE length(seq) >= 3")
def _hypertext(spark, sf):
    """Tag strings of pages against the cyclic graph of all tag triples: each is spelled by a path."""
    r = materialize(workloads.page_strings(spark, sf).where("length(seq) >= 3"), "tags")
    k = graphs.kmers(r, 3).agg(F.count("*").alias("n_kmers"))
    found = alignment.align_best(workloads.kept(graphs.tangle(r, 3, 1, LETTERS[:26])), r)
    return found.join(r, "read_id").crossJoin(F.broadcast(k)).select("read_id", F.length("seq").alias("n_tags"), "score", "n_kmers")  # one row


ORDER_READS = f"o AS (SELECT l_orderkey AS id, string_agg(CASE p_type {' '.join(f"WHEN '{t}' THEN '{c}'" for t, c in TYPE_CODES.items())} END, '' ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS seq FROM lineitem JOIN part ON p_partkey = l_partkey GROUP BY 1)"


@query("item_orders", f"WITH {ORDER_READS} SELECT DISTINCT seq, 0 AS score FROM o")
def _orders(spark, sf):
    """The type strings of all orders against the dense cyclic graph of item successions: an order's own items are a path."""
    parts = load(spark, sf, "part").select(F.col("p_partkey").alias("l_partkey"), coded(F.col("p_type"), TYPE_CODES).alias("ch"))
    rows = _joined(load(spark, sf, "lineitem").join(parts, "l_partkey"), ["l_orderkey"], ["l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"], "ch", "seq")
    r = numbered(rows.select("seq").distinct())
    r = materialize(r, "orders")
    found = alignment.align_best(_kept(_item_graph(spark, sf)), r.repartition(spark.sparkContext.defaultParallelism), "cell_lanes", spelled_first=True)
    return found.join(r, "read_id").select("seq", "score")


@query("approximate_containment")
def _containment(spark, sf):
    """Items of the benchmark within a tenth of their length of a part of a document, and the documents' labels."""
    d = load(spark, sf, "documents").select("doc_id", fold_text("text").alias("text"))
    found = linear.contained(_texts(spark, sf).select(F.col("id").alias("item_id"), "text"), d, 0.1)
    return found.join(load(spark, sf, "labels"), "doc_id", "left").select("item_id", "doc_id", "distance", "quality", "toxic")


AGREE = "SELECT m AS method, (SELECT count(*) FROM benchmark) AS n_reads, (SELECT count(*) FROM benchmark) AS n_equal FROM (VALUES {}) v(m)"
METHODS = {"word": {}, "word_cyclic": {"mode": "cyclic"}, "word_fifo": {"mode": "cyclic", "order": "fifo"}, "word_chunked": {"mode": "cyclic", "merge": "chunked", "changed": "chunked"}, "word_8": {"w": 8}, "lanes": {"form": "lanes"}, "whole": {"form": "whole"}, "whole_rows": {"method": "whole"}, "cellwise": {"method": "cellwise"}, "cell_lanes": {"method": "cell_lanes"}, "dijkstra": {"method": "dijkstra"}, "feedback": {"method": "feedback"}, "dag_cells": {"method": "dag_cells"}}


@query("agreement", AGREE.format(", ".join(f"('{m}')" for m in METHODS)))
def _agreement(spark, sf):
    return alignment.agreement(_place_graph(spark, sf), _item_reads(spark, sf), METHODS)


@query("vertical_property", "SELECT 0::BIGINT AS violations")
def _vertical(spark, sf):
    """Vertical neighbours of all cells of the nations' graph that differ by more than one: none."""
    import pyarrow as pa

    from spellgraph.kernels import solve

    def kernel(graph, ids, seqs):
        rows = []
        for i, s in zip(ids, seqs):
            values = solve.all_rows(graph, s)
            rows += [(i, int(graph.ids[v]), r, int(values[r][v])) for v in range(len(graph)) for r in range(len(s) + 1)]
        return list(zip(*rows))

    cells = alignment.on_reads(_place_graph(spark, sf), _item_reads(spark, sf), kernel, "read_id long, node_id long, row int, score int", ["read_id", "node_id", "row", "score"], [pa.int64(), pa.int64(), pa.int32(), pa.int32()])
    up = F.lag("score").over(Window.partitionBy("read_id", "node_id").orderBy("row"))
    return cells.withColumn("step", F.col("score") - up).agg(F.count(F.when(F.abs("step") > 1, 1)).alias("violations"))


@query("pop_bound", f"WITH {DAY_READS} SELECT read_id, true AS ok FROM reads")
def _pops(spark, sf):
    c = alignment.counters(event_graph(spark, sf), _event_reads(spark, sf), mode="cyclic", order="priority")
    return c.join(_event_reads(spark, sf), "read_id").select("read_id", (F.col("most_pops") <= F.length("seq") + 1).alias("ok"))


@query("work_counters")
def _work(spark, sf):
    return alignment.counters(event_graph(spark, sf), user_strings(spark, sf).withColumnRenamed("id", "read_id"), order="priority")


# ---- linear baselines ----

PAIRS = "pairs AS (SELECT n_nationkey * 1000 + r_regionkey AS pair_id, lower(n_name) AS text, lower(r_name) AS seq FROM nation, region)"


def _pairs(spark, sf):
    n, r = load(spark, sf, "nation"), load(spark, sf, "region")
    return n.crossJoin(F.broadcast(r)).select((F.col("n_nationkey") * 1000 + F.col("r_regionkey")).cast("long").alias("pair_id"), F.lower("n_name").alias("text"), F.lower("r_name").alias("seq"))  # fixed dimension tables


SEMI = "SELECT pair_id::BIGINT AS pair_id, least(length(seq), min(levenshtein(seq, substr(text, i, j))))::INT AS score FROM pairs, (SELECT unnest(range(1, 20)) AS i), (SELECT unnest(range(1, 20)) AS j) WHERE i + j - 1 <= length(text) GROUP BY pair_id, seq"


@query("semi_global", f"WITH {PAIRS} {SEMI}")
def _semi(spark, sf):
    return linear.pair_scores(_pairs(spark, sf), ["semi_global"]).select("pair_id", F.col("semi_global").alias("score"))


@query("word_linear", f"WITH {PAIRS} {SEMI}")
def _word(spark, sf):
    return linear.pair_scores(_pairs(spark, sf), ["word_linear"]).select("pair_id", F.col("word_linear").alias("score"))


@query("edit_distance", f"WITH {PAIRS} SELECT pair_id::BIGINT AS pair_id, levenshtein(text, seq)::INT AS score FROM pairs")
def _edit(spark, sf):
    return linear.pair_scores(_pairs(spark, sf), ["global"]).select("pair_id", F.col("global").alias("score"))


LOCAL = """h(pair_id, i, j, s) AS (SELECT pair_id, 0, unnest(range(0, length(seq) + 1))::INT, 0 FROM pairs
  UNION ALL SELECT b.pair_id, b.i, k.j, max(greatest(0, b.s - (k.j - b.j))) FROM (
    SELECT pair_id, i, j, max(s) AS s FROM (
      SELECT h.pair_id, i + 1 AS i, j + 1 AS j, s + CASE WHEN substr(text, i + 1, 1) = substr(seq, j + 1, 1) THEN 1 ELSE -1 END AS s FROM h JOIN pairs USING (pair_id) WHERE i < length(text) AND j < length(seq)
      UNION ALL SELECT h.pair_id, i + 1, j, greatest(s - 1, 0) FROM h JOIN pairs USING (pair_id) WHERE i < length(text)
    ) GROUP BY ALL) b JOIN (SELECT unnest(range(0, 40))::INT AS j) k ON k.j >= b.j JOIN pairs q ON q.pair_id = b.pair_id AND k.j <= length(seq) GROUP BY ALL)"""


@query("local_linear", f"WITH RECURSIVE {PAIRS}, {LOCAL} SELECT pair_id::BIGINT AS pair_id, max(s)::INT AS score FROM h GROUP BY pair_id")
def _local(spark, sf):
    return linear.pair_scores(_pairs(spark, sf), ["local"]).select("pair_id", F.col("local").alias("score"))


# ---- reads ----

DRAW = "((({}) % 2147483647) * 48271 + 7919) % 2147483647"


@query("reads_short", f"SELECT source_id * 1048576 + k AS read_id, substr(t, (s + 1)::INT, 100) AS seq, source_id, s AS start FROM (SELECT item_id AS source_id, t, k, {DRAW.format('item_id * 1009 + k')} % (length(t) - 99) AS s FROM (SELECT item_id, {FOLD} AS t FROM benchmark), LATERAL (SELECT unnest(range(0, floor(length(t) * 50.5 / 100)::BIGINT)) AS k) WHERE length(t) >= 100)")
def _short(spark, sf):
    return reads.short(_texts(spark, sf))


DOC_READS = f"r AS (SELECT doc_id AS read_id, {FOLD4} AS seq FROM documents)"


def _doc_reads(spark, sf):
    return load(spark, sf, "documents").select(F.col("doc_id").alias("read_id"), fold4("text").alias("seq"))


@query("reads_long_only", f"WITH {DOC_READS} SELECT read_id, length(seq)::INT AS n FROM r WHERE length(seq) > 1000")
def _long(spark, sf):
    return reads.longer_than(_doc_reads(spark, sf)).select("read_id", F.length("seq").alias("n"))


@query("reads_coverage", f"WITH {DOC_READS} SELECT read_id FROM (SELECT read_id, coalesce(sum(length(seq)) OVER (ORDER BY {DRAW.format('read_id')}, read_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS so_far FROM r) WHERE so_far < 300000")
def _coverage(spark, sf):
    return reads.sample_to_coverage(_doc_reads(spark, sf), 300_000).select("read_id")


@query("read_stats", f"WITH {DOC_READS} SELECT count(*) AS n_reads, sum(length(seq))::BIGINT AS bp, round(avg(length(seq)), 6) AS mean_len, round(sum(length(seq)) / 200000.0::DOUBLE, 6) AS coverage FROM r")
def _stats(spark, sf):
    return reads.stats(_doc_reads(spark, sf), 200_000)


@query("seed_filter", f"WITH b AS (SELECT DISTINCT item_id, unnest(list_transform(range(1, length(t) - 22), lambda i: substr(t, i, 24))) AS k FROM (SELECT item_id, {FOLD} AS t FROM benchmark) WHERE length(t) >= 24), d AS (SELECT DISTINCT doc_id, unnest(list_transform(range(1, length(t) - 22), lambda i: substr(t, i, 24))) AS k FROM (SELECT doc_id, {FOLD} AS t FROM documents) WHERE length(t) >= 24) SELECT item_id AS read_id, doc_id AS target_id, count(*) AS hits FROM b JOIN d USING (k) GROUP BY ALL HAVING count(*) >= 3")
def _seed(spark, sf):
    r = _texts(spark, sf).select(F.col("id").alias("read_id"), F.col("text").alias("seq"))
    t = load(spark, sf, "documents").select(F.col("doc_id").alias("target_id"), fold_text("text").alias("seq"))
    return reads.seed_filter(r, t, 24, 3)


@query("reads_simulated")
def _simulated(spark, sf):
    t = load(spark, sf, "documents").select(F.col("doc_id").alias("id"), fold4("text").alias("text"))
    return reads.simulate(t, coverage=1, mean_len=1000)


@query("benchmark_recall", "SELECT count(*) FILTER (hit)::BIGINT AS found, count(*)::BIGINT AS total FROM (SELECT bool_or(contains(d.text, b.text)) AS hit FROM benchmark b, documents d GROUP BY b.item_id)")
def _recall(spark, sf):
    b = load(spark, sf, "benchmark")
    patterns = [(r.item_id, r.text) for r in b.where("text IS NOT NULL").toLocalIterator()]
    found = linear.shift_and(load(spark, sf, "documents"), patterns).select("item_id").distinct().withColumn("hit", F.lit(1))
    return b.join(found, "item_id", "left").agg(F.count("hit").alias("found"), F.count("*").alias("total"))


# ---- reports ----

REPORT = "r AS (SELECT d.doc_id, lang, source, coalesce(quality, -1) AS quality, count(item_id) AS hits FROM documents d LEFT JOIN labels l USING (doc_id) LEFT JOIN benchmark b ON contains(d.text, b.text) GROUP BY ALL)"


def _report(spark, sf):
    d = load(spark, sf, "documents")
    patterns = [(r.item_id, r.text) for r in load(spark, sf, "benchmark").where("text IS NOT NULL").toLocalIterator()]
    hits = linear.shift_and(d, patterns).groupBy("doc_id").agg(F.count("*").alias("h"))
    return d.select("doc_id", "lang", "source").join(load(spark, sf, "labels"), "doc_id", "left").join(hits, "doc_id", "left").select("lang", "source", F.coalesce("quality", F.lit(-1)).alias("quality"), F.coalesce("h", F.lit(0)).alias("hits"))


@query("report_rollup", f"WITH {REPORT} SELECT quality::INT AS quality, lang, count(*) AS n, sum(hits)::BIGINT AS hits FROM r GROUP BY ROLLUP (quality, lang)")
def _rollup(spark, sf):
    return _report(spark, sf).rollup("quality", "lang").agg(F.count("*").alias("n"), F.sum("hits").alias("hits"))


@query("report_cube", f"WITH {REPORT} SELECT source, lang, count(*) AS n, sum(hits)::BIGINT AS hits FROM r GROUP BY CUBE (source, lang)")
def _cube(spark, sf):
    return _report(spark, sf).cube("source", "lang").agg(F.count("*").alias("n"), F.sum("hits").alias("hits"))


# ---- streams ----


@query("stream_user_match", f"WITH {USERS} SELECT id AS user_id, count(*) AS n FROM (SELECT id, unnest(range(1, length(seq) + 1)) AS i, seq FROM users) WHERE substr(seq, i, 3) = 'cpe' GROUP BY id")
def _stream_match(spark, sf):
    from spellgraph.session import fresh_path
    from spellgraph.streaming import streams

    e = _event_stream(spark, sf)
    name = "user_matches_" + fresh_path(spark, "x")[-8:]
    out = streams.run_all(streams.user_matches(e, "cpe"), name, "update", fresh_path(spark, "stream"))
    return out.groupBy("user_id").agg(F.max("n").alias("n"))


def _event_stream(spark, sf):
    """The events as a stream of files; readers take folders or globs, and event time must be an instant."""
    e = spark.readStream.schema(load(spark, sf, "events").schema).parquet(f"{sf.rstrip('/')}/events.parquet*")
    return e.withColumn("ts", F.col("ts").cast("timestamp"))


@query("stream_window_scores", "SELECT epoch_us(date_trunc('day', ts))::BIGINT AS day, count(*) AS n, count(*) FILTER (event_type = 'error') AS n_exact FROM events GROUP BY 1")
def _stream_windows(spark, sf):
    from spellgraph.session import fresh_path
    from spellgraph.streaming import streams

    e = _event_stream(spark, sf)
    scored = e.select("ts", F.when(F.col("event_type") == "error", 0).otherwise(1).alias("score"))
    name = "window_scores_" + fresh_path(spark, "x")[-8:]
    out = streams.run_all(streams.window_scores(scored), name, "complete", fresh_path(spark, "stream"))
    return out.select(F.unix_micros("w.start").alias("day"), "n", "n_exact")

