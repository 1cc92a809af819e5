"""Named queries over the given tables, and the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgemine.functions.canonical import code_from_text, named_text
from edgemine.model import Budget, LabeledGraph, ParallelPolicy
from edgemine.operators import overlap, relational
from edgemine.operators import support as supports
from edgemine.operators.extend import Pattern, accepted_children, extend, materialize, register_extensions, seed_embeddings, seeds
from edgemine.operators.prepare import graph_stats, incidence, labelled_edges, multiplied, present, prune_edges
from edgemine.plans import experiments, metrics, schedule
from edgemine.plans.miner import live_edges, mine
from edgemine.session import table
from edgemine.sources.builders import CLASSES, GRAPHS
from edgemine.streaming import edges as streams

FLAGSHIP = "mine_upper_order_forest_k2"
SQL_GRAPHS = ("order_forest", "order_rings", "supply_net", "event_chain", "dialogue_chain")

#: Edges of each stand-in graph as SQL: (comp, u, lu, le, v, lv), and its vertices (comp, u, lu).
LINES = """lines AS (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity,
  l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS n FROM lineitem)"""
GRAPH_SQL = {
    "order_forest": LINES
    + """,
v AS (SELECT c_custkey AS comp, 'c' || c_custkey AS u, 'C:' || c_mktsegment AS lu FROM customer
  UNION ALL SELECT o_custkey, 'o' || o_orderkey, 'O:' || o_orderpriority FROM orders
  UNION ALL SELECT o_custkey, 'l' || l_orderkey || '.' || n, 'L:' || l_returnflag || l_linestatus FROM lines JOIN orders ON l_orderkey = o_orderkey),
g AS (SELECT o_custkey AS comp, 'c' || o_custkey AS u, 'C:' || c_mktsegment AS lu, 'placed' || o_orderstatus AS le, 'o' || o_orderkey AS v, 'O:' || o_orderpriority AS lv
  FROM orders JOIN customer ON o_custkey = c_custkey
  UNION ALL SELECT o_custkey, 'o' || o_orderkey, 'O:' || o_orderpriority, 'has', 'l' || l_orderkey || '.' || n, 'L:' || l_returnflag || l_linestatus
  FROM lines JOIN orders ON l_orderkey = o_orderkey)""",
    "order_rings": LINES
    + """,
v AS (SELECT o_orderkey AS comp, 'o' || o_orderkey AS u, 'O:' || o_orderpriority AS lu FROM orders
  UNION ALL SELECT l_orderkey, 'l' || l_orderkey || '.' || n, 'L:' || l_returnflag || l_linestatus FROM lines),
g AS (SELECT l_orderkey AS comp, 'o' || o_orderkey AS u, 'O:' || o_orderpriority AS lu, 'has' AS le, 'l' || l_orderkey || '.' || n AS v, 'L:' || l_returnflag || l_linestatus AS lv
  FROM lines JOIN orders ON l_orderkey = o_orderkey
  UNION ALL SELECT b.l_orderkey, 'l' || a.l_orderkey || '.' || a.n, 'L:' || a.l_returnflag || a.l_linestatus, 'next', 'l' || b.l_orderkey || '.' || b.n, 'L:' || b.l_returnflag || b.l_linestatus
  FROM lines a JOIN lines b ON a.l_orderkey = b.l_orderkey AND b.n = a.n + 1)""",
    "supply_net": """
g AS (SELECT DISTINCT 0 AS comp, 'p' || l_partkey AS u, 'P:' || p_brand AS lu, 'supplies' AS le, 's' || l_suppkey AS v, 'S:' || n_name AS lv
  FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey),
v AS (SELECT DISTINCT comp, u, lu FROM (SELECT comp, u, lu FROM g UNION ALL SELECT comp, v, lv FROM g))""",
    "event_chain": """
chain AS (SELECT *, lag(event_id) OVER w AS p, lag(event_type) OVER w AS pt FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
v AS (SELECT user_id AS comp, 'e' || event_id AS u, event_type AS lu FROM events),
g AS (SELECT user_id AS comp, 'e' || p AS u, pt AS lu, 'then' AS le, 'e' || event_id AS v, event_type AS lv FROM chain WHERE p IS NOT NULL)""",
    "dialogue_chain": """
turns AS (SELECT conv_id, turn, role || CAST(least(4, length(text) // 200) AS VARCHAR) AS lu FROM conversations),
chain AS (SELECT *, lag(turn) OVER w AS p, lag(lu) OVER w AS pl FROM turns WINDOW w AS (PARTITION BY conv_id ORDER BY turn)),
v AS (SELECT conv_id AS comp, conv_id || '.' || turn AS u, lu FROM turns),
g AS (SELECT conv_id AS comp, conv_id || '.' || p AS u, pl AS lu, 'reply' AS le, conv_id || '.' || turn AS v, lu AS lv FROM chain WHERE p IS NOT NULL)""",
}
BOTH_WAYS = "w AS (SELECT comp, u, lu, le, v, lv, u || '>' || v AS e FROM g UNION ALL SELECT comp, v, lv, le, u, lu, u || '>' || v FROM g)"


#: Roots and graphs of the remaining stand-ins; components by walking from every vertex to all it reaches, or down from the root.
GRAPH_SQL |= {
    "event_chain_8h": """
chain AS (SELECT *, lag(event_id) OVER w AS p, lag(event_type) OVER w AS pt, lag(ts) OVER w AS pts FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
linked AS (SELECT *, p IS NOT NULL AND epoch_us(ts) - epoch_us(pts) <= 8 * 3600000000 AS near FROM chain),
runs AS (SELECT *, CAST(user_id AS VARCHAR) || '.' || sum(CASE WHEN near THEN 0 ELSE 1 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS comp FROM linked),
v AS (SELECT comp, 'e' || event_id AS u, event_type AS lu FROM runs),
g AS (SELECT comp, 'e' || p AS u, pt AS lu, 'then' AS le, 'e' || event_id AS v, event_type AS lv FROM runs WHERE near)""",
    "dom_forest": relational.DOM_SQL
    + """,
down(page_id, pos, root) AS (SELECT page_id, pos, pos FROM dom WHERE parent IS NULL UNION ALL SELECT d.page_id, d.pos, root FROM down JOIN dom d ON d.page_id = down.page_id AND d.parent = down.pos),
placed AS (SELECT dom.*, page_id || '.' || root AS comp FROM dom JOIN down USING (page_id, pos)),
v AS (SELECT comp, page_id || '.' || pos AS u, tag AS lu FROM placed),
g AS (SELECT a.comp, b.page_id || '.' || b.pos AS u, b.tag AS lu, 'child' AS le, a.page_id || '.' || a.pos AS v, a.tag AS lv FROM placed a JOIN placed b ON a.page_id = b.page_id AND a.parent = b.pos)""",
    "doc_overlap": """
lines AS (SELECT DISTINCT doc_id, coalesce(lang, '') AS lang, line FROM (SELECT doc_id, lang, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) >= 40),
firsts AS (SELECT line, min(doc_id) AS src FROM lines GROUP BY line HAVING min(doc_id) < max(doc_id)),
shared AS (SELECT lines.*, src FROM lines JOIN firsts USING (line)),
pairs AS (SELECT src, doc_id AS dst, CAST(least(3, count(*)) AS VARCHAR) AS le FROM shared WHERE src < doc_id GROUP BY src, doc_id),
ends AS (SELECT src AS a, dst AS b FROM pairs UNION ALL SELECT dst, src FROM pairs),
reach(id, other) AS (SELECT DISTINCT doc_id, doc_id FROM shared UNION SELECT id, b FROM reach JOIN ends ON other = a),
comps AS (SELECT id, min(other) AS comp FROM reach GROUP BY id),
v AS (SELECT DISTINCT comp, CAST(doc_id AS VARCHAR) AS u, lang AS lu FROM shared JOIN comps ON id = doc_id),
g AS (SELECT comp, CAST(src AS VARCHAR) AS u, a.lu, le, CAST(dst AS VARCHAR) AS v, b.lu AS lv FROM pairs JOIN comps ON id = src
  JOIN (SELECT u, lu FROM v) a ON a.u = CAST(src AS VARCHAR) JOIN (SELECT u, lu FROM v) b ON b.u = CAST(dst AS VARCHAR))""",
    "knn_graph": """
near AS (SELECT q.vec_id AS query, e.vec_id, row_number() OVER (PARTITION BY q.vec_id ORDER BY list_cosine_similarity(CAST(e.embedding AS DOUBLE[]), CAST(q.embedding AS DOUBLE[])) DESC, e.vec_id) AS place
  FROM embeddings q JOIN embeddings e ON q.vec_id <> e.vec_id WHERE q.vec_id % 50 = 0),
pairs AS (SELECT DISTINCT least(query, vec_id) AS src, greatest(query, vec_id) AS dst FROM near WHERE place <= 5),
ends AS (SELECT src AS a, dst AS b FROM pairs UNION ALL SELECT dst, src FROM pairs),
reach(id, other) AS (SELECT DISTINCT a, a FROM ends UNION SELECT id, b FROM reach JOIN ends ON other = a),
comps AS (SELECT id, min(other) AS comp FROM reach GROUP BY id),
v AS (SELECT comp, CAST(id AS VARCHAR) AS u, CAST(label AS VARCHAR) AS lu FROM comps JOIN embeddings ON id = vec_id),
g AS (SELECT a.comp, a.u, a.lu, 'near' AS le, b.u AS v, b.lu AS lv FROM pairs JOIN v a ON a.u = CAST(src AS VARCHAR) JOIN v b ON b.u = CAST(dst AS VARCHAR))""",
}


def _sql(graph: str, *ctes: str, body: str) -> str:
    return "WITH RECURSIVE " + ",\n".join([GRAPH_SQL[graph].strip(), *ctes]) + "\n" + body


def _build(name: str) -> Callable[[SparkSession, str], LabeledGraph]:
    return (GRAPHS | CLASSES)[name]


def _named(df: DataFrame, graph: LabeledGraph, **columns: str) -> DataFrame:
    """Label numbers of some columns replaced by names: ``column='v'`` or ``'e'``."""
    for c, kind in columns.items():
        names = graph.labels.where(F.col("kind") == kind).select(F.col("label").alias(c), F.col("name").alias(f"{c}_name"))
        df = df.join(names, c).drop(c).withColumnRenamed(f"{c}_name", c)
    return df


def _gstats(name):
    return lambda spark, sf_dir: graph_stats(_build(name)(spark, sf_dir))


def _gstats_sql(name):
    return _sql(
        name,
        "per AS (SELECT comp, count(*) AS n FROM g GROUP BY comp)",
        body="""SELECT count(*) AS n_comps, min(n) AS min_edges, max(n) AS max_edges, round(avg(n), 4) AS avg_edges, CAST(sum(n) AS BIGINT) AS n_edges,
  (SELECT count(*) FROM v) AS n_vertices, (SELECT count(DISTINCT lu) FROM v) AS n_vlabels, (SELECT count(DISTINCT le) FROM g) AS n_elabels FROM per""",
    )


def _degrees(name):
    def query(spark, sf_dir):
        g = _build(name)(spark, sf_dir)
        d = incidence(g).groupBy("vid").agg(F.count(F.lit(1)).alias("degree"))
        all_ = g.vertices.join(d, "vid", "left").groupBy("vlabel", F.coalesce("degree", F.lit(0)).alias("degree")).agg(F.count(F.lit(1)).alias("n_vertices"))
        return _named(all_, g, vlabel="v").select(F.col("vlabel").alias("label"), "degree", "n_vertices")

    return query


def _degrees_sql(name):
    return _sql(
        name,
        BOTH_WAYS,
        "d AS (SELECT u, count(*) AS degree FROM w GROUP BY u)",
        body="SELECT lu AS label, coalesce(degree, 0) AS degree, count(*) AS n_vertices FROM v LEFT JOIN d USING (u) GROUP BY ALL",
    )


def _components(name):
    def query(spark, sf_dir):
        g = _build(name)(spark, sf_dir)
        v, e = g.vertices.groupBy("comp").agg(F.count(F.lit(1)).alias("n_vertices")), g.edges.groupBy("comp").agg(F.count(F.lit(1)).alias("n_edges"))
        sizes = v.join(e, "comp", "left").select("n_vertices", F.coalesce("n_edges", F.lit(0)).alias("n_edges"))
        return sizes.groupBy("n_vertices", "n_edges").agg(F.count(F.lit(1)).alias("n_comps"))

    return query


def _components_sql(name):
    return _sql(
        name,
        "a AS (SELECT comp, count(*) AS n_vertices FROM v GROUP BY comp)",
        "b AS (SELECT comp, count(*) AS n_edges FROM g GROUP BY comp)",
        body="SELECT n_vertices, coalesce(n_edges, 0) AS n_edges, count(*) AS n_comps FROM a LEFT JOIN b USING (comp) GROUP BY ALL",
    )


def _labels(name):
    return lambda spark, sf_dir: _build(name)(spark, sf_dir).labels


def _labels_sql(name):
    return _sql(
        name,
        body="""SELECT 'v' AS kind, CAST(row_number() OVER (ORDER BY lu) - 1 AS INTEGER) AS label, lu AS name FROM (SELECT DISTINCT lu FROM v)
UNION ALL SELECT 'e', CAST(row_number() OVER (ORDER BY le) - 1 AS INTEGER), le FROM (SELECT DISTINCT le FROM g)""",
    )


def _seed(name):
    def query(spark, sf_dir):
        g = _build(name)(spark, sf_dir)
        from edgemine.operators.prepare import seed_patterns

        named = _named(seed_patterns(labelled_edges(g), 1), g, la="v", lb="v", le="e")
        return named.select(F.least("la", "lb").alias("la"), "le", F.greatest("la", "lb").alias("lb"), "support")

    return query


def _seed_sql(name):
    return _sql(name, body="SELECT least(lu, lv) AS la, le, greatest(lu, lv) AS lb, count(*) AS support FROM g GROUP BY ALL")


def _level(spark, graph: LabeledGraph, k: int, min_freq: int = 1) -> tuple[list[Pattern], DataFrame]:
    """All patterns of ``k`` edges and their embeddings, without a support measure in between."""
    from edgemine.session import written

    edges = written(labelled_edges(graph), "labelled-edges")
    inc = written(incidence(graph, edges), "incidence")
    patterns = seeds(edges, min_freq, graph.copies)
    rows = seed_embeddings(spark, edges, patterns)
    for _ in range(k - 1):
        raw = extend(rows, inc, graph.forest)
        children = accepted_children(register_extensions(raw).collect(), {p.pid: p for p in patterns}, "generating_parent", Budget())
        patterns, rows = list(children.patterns.values()), written(materialize(raw, children), "embeddings")
    return patterns, rows


def path_text(code, names: dict[str, dict[int, str]]) -> str:
    """Vertex labels along a pattern that is a path, in the direction that reads less."""
    around: dict[int, list[int]] = {}
    label: dict[int, str] = {}
    for i, j, li, _, lj in code:
        around.setdefault(i, []).append(j)
        around.setdefault(j, []).append(i)
        label[i], label[j] = names["v"][li], names["v"][lj]
    at, before, walk = next(v for v in sorted(around) if len(around[v]) == 1), None, []
    while at is not None:
        walk.append(label[at])
        at, before = next((v for v in around[at] if v != before), None), at
    return min(">".join(walk), ">".join(reversed(walk)))


def _legs(spark, graph: LabeledGraph, patterns: list[Pattern]) -> DataFrame:
    """Two-edge patterns as center and sorted legs, the form that the SQL uses."""
    names = graph.names()
    rows = []
    for p in patterns:
        center = next(x for x in (0, 1, 2) if sum(x in (i, j) for i, j, *_ in p.code) == 2)
        legs = sorted(names["e"][le] + "~" + names["v"][lj if i == center else li] for i, j, li, le, lj in p.code)
        label = next(li if i == center else lj for i, j, li, le, lj in p.code if center in (i, j))
        rows.append((p.pid, names["v"][label], legs[0], legs[1]))
    return spark.createDataFrame(rows, "pid bigint, center string, leg1 string, leg2 string")


def _cherries(name):
    """Two-edge patterns: embeddings, and the budget and image bounds per component, summed."""

    def query(spark, sf_dir):
        g = _build(name)(spark, sf_dir)
        patterns, rows = _level(spark, g, 2)
        per = supports.plain_bounds(rows, patterns).groupBy("pid").agg(F.sum("count").alias("n_emb"), F.sum("budget").alias("budget"), F.sum("image").alias("image"), F.sum(F.least("budget", "image")).alias("upper"))
        return per.join(_legs(spark, g, patterns), "pid").select("center", "leg1", "leg2", "n_emb", "budget", "image", "upper")

    return query


CHERRIES = """c AS (SELECT a.comp, a.u, a.lu AS center, a.le || '~' || a.lv AS leg1, b.le || '~' || b.lv AS leg2, a.e AS e1, b.e AS e2
  FROM w a JOIN w b ON a.u = b.u AND a.e <> b.e
  WHERE a.le || '~' || a.lv < b.le || '~' || b.lv OR (a.le || '~' || a.lv = b.le || '~' || b.lv AND a.e < b.e))"""


def _cherries_sql(name):
    return _sql(
        name,
        BOTH_WAYS,
        CHERRIES,
        "n AS (SELECT comp, center, leg1, leg2, count(*) AS n_emb, count(DISTINCT e1) AS d1, count(DISTINCT e2) AS d2 FROM c GROUP BY ALL)",
        "b AS (SELECT comp, center, leg1, leg2, count(DISTINCT e) AS d FROM (SELECT comp, center, leg1, leg2, e1 AS e FROM c UNION ALL SELECT comp, center, leg1, leg2, e2 FROM c) GROUP BY ALL)",
        "m AS (SELECT n.*, d // 2 AS budget, CASE WHEN leg1 = leg2 THEN d // 2 ELSE least(d1, d2) END AS image FROM n JOIN b USING (comp, center, leg1, leg2))",
        body="""SELECT center, leg1, leg2, CAST(sum(n_emb) AS BIGINT) AS n_emb, CAST(sum(budget) AS BIGINT) AS budget,
  CAST(sum(image) AS BIGINT) AS image, CAST(sum(least(budget, image)) AS BIGINT) AS upper FROM m GROUP BY ALL""",
    )


def cherry_supply(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two-edge patterns of the giant component by the degrees of their centers: embeddings and exact support without making any."""
    g = _build("supply_net")(spark, sf_dir)
    legs = incidence(g).groupBy("vid", "nlabel").agg(F.count(F.lit(1)).alias("d")).join(g.vertices.select("vid", F.col("vlabel").alias("center")), "vid")
    named = _named(legs, g, center="v", nlabel="v").select("vid", "center", F.col("nlabel").alias("leg1"), F.col("d").alias("d1"))
    other = named.select("vid", F.col("leg1").alias("leg2"), F.col("d1").alias("d2"))
    met = named.join(other, "vid").where("leg1 < leg2 or leg1 = leg2 and d1 > 1")
    same = F.col("leg1") == F.col("leg2")
    n = F.when(same, F.expr("d1 * (d1 - 1) div 2")).otherwise(F.col("d1") * F.col("d2"))
    most = F.when(same, F.expr("d1 div 2")).otherwise(F.least("d1", "d2"))
    return met.groupBy("center", "leg1", "leg2").agg(F.sum(n).alias("n_emb"), F.sum(most).alias("support"))


CHERRY_SUPPLY_SQL = _sql(
    "supply_net",
    BOTH_WAYS,
    "d AS (SELECT u, lu AS center, lv AS leg, count(*) AS d FROM w GROUP BY ALL)",
    body="""SELECT a.center, a.leg AS leg1, b.leg AS leg2, CAST(sum(CASE WHEN a.leg = b.leg THEN a.d * (a.d - 1) // 2 ELSE a.d * b.d END) AS BIGINT) AS n_emb,
  CAST(sum(CASE WHEN a.leg = b.leg THEN a.d // 2 ELSE least(a.d, b.d) END) AS BIGINT) AS support
FROM d a JOIN d b ON a.u = b.u AND (a.leg < b.leg OR a.leg = b.leg AND a.d > 1) GROUP BY ALL""",
)


def path3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three-edge paths of the order forest from a line over its order and customer to another order: embeddings and edge budget without making any.

    A customer's orders count by kind (priority, status).  Of a kind, ``m`` lines of a label are on ``a`` orders; with another kind of
    ``n`` orders they make m * n paths over m + a + n edges, with their own kind m * (n - 1) paths over m + n edges (two orders at
    least).  Lines are shuffled once, by order, and orders twice, by order and by customer.
    """
    customers = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("comp"), present(F.concat(F.lit("C:"), "c_mktsegment")).alias("customer"))
    kind = (present(F.concat(F.lit("O:"), "o_orderpriority")).alias("near"), present(F.concat(F.lit("placed"), "o_orderstatus")).alias("placed1"))
    orders = table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("comp"), *kind).where("comp is not null")
    lines = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), present(F.concat(F.lit("L:"), "l_returnflag", "l_linestatus")).alias("line")).where("o_orderkey is not null")
    counted = lines.repartition("o_orderkey").groupBy("o_orderkey", "line").agg(F.count(F.lit(1)).alias("m"))
    per = counted.groupBy("o_orderkey").agg(F.collect_list(F.struct("line", "m")).alias("lines"))  # one row a label of an order's lines
    placed = orders.join(per, "o_orderkey", "left").select("comp", "near", "placed1", "lines").repartition("comp")
    far = placed.groupBy("comp", F.col("near").alias("far"), F.col("placed1").alias("placed2")).agg(F.count(F.lit(1)).alias("n"))
    near = placed.select("comp", "near", "placed1", F.explode("lines").alias("l")).groupBy("comp", "near", "placed1", "l.line").agg(F.sum("l.m").alias("m"), F.count(F.lit(1)).alias("a"))
    same = (F.col("near") == F.col("far")) & (F.col("placed1") == F.col("placed2"))
    met = near.join(far, "comp").where(~same | (F.col("n") > 1)).join(customers, "comp")
    paths = F.col("m") * F.when(same, F.col("n") - 1).otherwise(F.col("n"))
    budget = F.floor((F.col("m") + F.col("n") + F.when(same, 0).otherwise(F.col("a"))) / 3)
    return met.groupBy("line", "near", "customer", "far", "placed1", "placed2").agg(F.sum(paths).alias("n_emb"), F.sum(budget).alias("budget"))


PATH3_SQL = _sql(
    "order_forest",
    "p AS (SELECT * FROM g WHERE le <> 'has')",
    """x AS (SELECT h.comp, h.lv AS line, h.lu AS near, a.lu AS customer, b.lv AS far, a.le AS placed1, b.le AS placed2, [h.u || h.v, a.u || a.v, b.u || b.v] AS es
  FROM g h JOIN p a ON h.le = 'has' AND a.v = h.u JOIN p b ON b.u = a.u AND b.v <> a.v)""",
    "n AS (SELECT comp, line, near, customer, far, placed1, placed2, count(*) AS n FROM x GROUP BY ALL)",
    "d AS (SELECT comp, line, near, customer, far, placed1, placed2, count(DISTINCT e) // 3 AS b FROM (SELECT * EXCLUDE es, unnest(es) AS e FROM x) GROUP BY ALL)",
    body="""SELECT line, near, customer, far, placed1, placed2, CAST(sum(n) AS BIGINT) AS n_emb, CAST(sum(b) AS BIGINT) AS budget
FROM n JOIN d USING (comp, line, near, customer, far, placed1, placed2) GROUP BY ALL""",
)


def cherry_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact support of all two-edge patterns of the order forest by search, to hold against closed forms."""
    g = _build("order_forest")(spark, sf_dir)
    patterns, rows = _level(spark, g, 2)
    out = supports.support(rows, patterns, "exact").join(_legs(spark, g, patterns), "pid")
    return out.select("center", "leg1", "leg2", "n_emb", supports.settled().alias("support"))


CHERRY_EXACT_SQL = _sql(
    "order_forest",
    BOTH_WAYS,
    "d AS (SELECT u, lu AS center, le || '~' || lv AS leg, count(*) AS d FROM w GROUP BY ALL)",
    body="""SELECT a.center, a.leg AS leg1, b.leg AS leg2, CAST(sum(CASE WHEN a.leg = b.leg THEN a.d * (a.d - 1) // 2 ELSE a.d * b.d END) AS BIGINT) AS n_emb,
  CAST(sum(CASE WHEN a.leg = b.leg THEN a.d // 2 ELSE least(a.d, b.d) END) AS BIGINT) AS support
FROM d a JOIN d b ON a.u = b.u AND (a.leg < b.leg OR a.leg = b.leg AND a.d > 1) GROUP BY ALL""",
)


def cherry_event_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact support of two-edge patterns on event chains."""
    g = _build("event_chain")(spark, sf_dir)
    patterns, rows = _level(spark, g, 2)
    return supports.support(rows, patterns, "exact").join(_legs(spark, g, patterns), "pid").select("center", "leg1", "leg2", "n_emb", supports.settled().alias("support"))


#: Cherries of a chain conflict only with the next position, so runs of consecutive ones give ceil(length / 2).
CHERRY_EVENT_SQL = """WITH s AS (SELECT user_id, row_number() OVER w AS i, event_type AS t, lag(event_type) OVER w AS a, lead(event_type) OVER w AS b
  FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
c AS (SELECT user_id, i, t AS center, 'then~' || least(a, b) AS leg1, 'then~' || greatest(a, b) AS leg2 FROM s WHERE a IS NOT NULL AND b IS NOT NULL),
r AS (SELECT *, i - row_number() OVER (PARTITION BY user_id, center, leg1, leg2 ORDER BY i) AS run FROM c),
n AS (SELECT center, leg1, leg2, count(*) AS n FROM r GROUP BY user_id, center, leg1, leg2, run)
SELECT center, leg1, leg2, CAST(sum(n) AS BIGINT) AS n_emb, CAST(sum((n + 1) // 2) AS BIGINT) AS support FROM n GROUP BY ALL"""


def star_closed_form(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three equal legs at a center of the order forest: embeddings and exact support without making any."""
    g = _build("order_forest")(spark, sf_dir)
    e = labelled_edges(g)
    d = incidence(g, e).join(g.vertices.select("vid", F.col("vlabel").alias("center")), "vid").groupBy("vid", "center", "elabel", "nlabel").agg(F.count(F.lit(1)).alias("d")).where("center <> nlabel and d >= 3")
    n = F.expr("d * (d - 1) * (d - 2) div 6")
    out = d.groupBy("center", "elabel", "nlabel").agg(F.sum(n).alias("n_emb"), F.sum(F.expr("d div 3")).alias("support"))
    named = _named(out, g, center="v", nlabel="v", elabel="e")
    return named.select("center", F.concat("elabel", F.lit("~"), "nlabel").alias("leg"), "n_emb", "support")


STAR_SQL = _sql(
    "order_forest",
    BOTH_WAYS,
    "d AS (SELECT u, lu AS center, le || '~' || lv AS leg, count(*) AS d FROM w WHERE lu <> lv GROUP BY ALL HAVING count(*) >= 3)",
    body="SELECT center, leg, CAST(sum(d * (d - 1) * (d - 2) // 6) AS BIGINT) AS n_emb, CAST(sum(d // 3) AS BIGINT) AS support FROM d GROUP BY ALL",
)


def triangles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Triangles of the order rings by closing edges only: order label, sorted line labels, embeddings and edge budget."""
    g = _build("order_ring_classes")(spark, sf_dir)
    patterns, rows = _level(spark, g, 2)
    inc = incidence(g)
    raw = extend(rows, inc, kind="close")
    children = accepted_children(register_extensions(raw).collect(), {p.pid: p for p in patterns}, "generating_parent", Budget())
    names = g.names()["v"]
    made = materialize(raw, children)
    kinds = list(children.patterns.values())
    label = {}
    for p in kinds:
        corners = sorted({(i, li) for i, _, li, _, _ in p.code} | {(j, lj) for _, j, _, _, lj in p.code})
        order = [names[x] for _, x in corners if names[x].startswith("O:")]
        lines = sorted(names[x] for _, x in corners if names[x].startswith("L:"))
        label[p.pid] = (order[0], *lines)
    table = spark.createDataFrame([(k, *v) for k, v in label.items()], "pid bigint, o string, l1 string, l2 string")
    per = multiplied(supports.plain_bounds(made, kinds), g.copies, "count", "budget").join(table, "pid")
    return per.groupBy("o", "l1", "l2").agg(F.sum("count").alias("n_emb"), F.sum("budget").alias("budget"))


TRIANGLE_SQL = "WITH " + LINES + """,
t AS (SELECT a.l_orderkey AS comp, 'O:' || o_orderpriority AS o, a.n,
  least('L:' || a.l_returnflag || a.l_linestatus, 'L:' || b.l_returnflag || b.l_linestatus) AS l1, greatest('L:' || a.l_returnflag || a.l_linestatus, 'L:' || b.l_returnflag || b.l_linestatus) AS l2
  FROM lines a JOIN lines b ON a.l_orderkey = b.l_orderkey AND b.n = a.n + 1 JOIN orders ON a.l_orderkey = o_orderkey),
e AS (SELECT comp, o, l1, l2, unnest([2 * n, 2 * n + 2, 2 * n + 1]) AS e FROM t),
m AS (SELECT comp, o, l1, l2, count(DISTINCT e) // 3 AS budget, count(*) // 3 AS n_emb FROM e GROUP BY ALL)
SELECT o, l1, l2, CAST(sum(n_emb) AS BIGINT) AS n_emb, CAST(sum(budget) AS BIGINT) AS budget FROM m GROUP BY ALL"""


def overlap_pairs_cherry(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = _build("order_forest")(spark, sf_dir)
    patterns, rows = _level(spark, g, 2)
    pairs = overlap.overlap_pairs(rows).groupBy("pid").agg(F.count(F.lit(1)).alias("n_pairs"))
    return pairs.join(_legs(spark, g, patterns), "pid").select("center", "leg1", "leg2", "n_pairs")


#: Two cherries of one center share a leg: with equal legs, d * C(d - 1, 2) pairs; with unequal, d1 * C(d2, 2) + d2 * C(d1, 2).
PAIRS_SQL = _sql(
    "order_forest",
    BOTH_WAYS,
    "d AS (SELECT u, lu AS center, le || '~' || lv AS leg, count(*) AS d FROM w GROUP BY ALL)",
    "p AS (SELECT a.center, a.leg AS leg1, b.leg AS leg2, CASE WHEN a.leg = b.leg THEN a.d * ((a.d - 1) * (a.d - 2) // 2) ELSE a.d * (b.d * (b.d - 1) // 2) + b.d * (a.d * (a.d - 1) // 2) END AS n FROM d a JOIN d b ON a.u = b.u AND a.leg <= b.leg)",
    body="SELECT center, leg1, leg2, CAST(sum(n) AS BIGINT) AS n_pairs FROM p GROUP BY ALL HAVING sum(n) > 0",
)


def overlap_degree_cherry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per pattern: overlap pairs, greatest degree, and the degree bound summed over components."""
    g = _build("order_forest")(spark, sf_dir)
    patterns, rows = _level(spark, g, 2)
    per = overlap.overlap_degree(rows).groupBy("pid").agg(F.sum("pairs").alias("n_pairs"), F.max("max_degree").alias("max_degree"), F.sum("bound").alias("bound"))
    return per.join(_legs(spark, g, patterns), "pid").select("center", "leg1", "leg2", "n_pairs", "max_degree", "bound")


DEGREE_SQL = _sql(
    "order_forest",
    BOTH_WAYS,
    "d AS (SELECT comp, u, lu AS center, le || '~' || lv AS leg, count(*) AS d FROM w GROUP BY ALL)",
    """c AS (SELECT a.comp, a.center, a.leg AS leg1, b.leg AS leg2, CASE WHEN a.leg = b.leg THEN a.d * (a.d - 1) // 2 ELSE a.d * b.d END AS n,
  CASE WHEN a.leg = b.leg THEN 2 * (a.d - 2) ELSE a.d + b.d - 2 END AS degree FROM d a JOIN d b ON a.u = b.u AND (a.leg < b.leg OR a.leg = b.leg AND a.d > 1))""",
    "p AS (SELECT comp, center, leg1, leg2, sum(n) AS n, sum(n * degree) // 2 AS pairs, max(degree) AS most FROM c GROUP BY ALL)",
    body="""SELECT center, leg1, leg2, CAST(sum(pairs) AS BIGINT) AS n_pairs, CAST(max(most) AS BIGINT) AS max_degree,
  CAST(sum(CASE WHEN most > 0 THEN floor(n - pairs / most) ELSE n END) AS BIGINT) AS bound FROM p GROUP BY ALL""",
)


def _scale(spark: SparkSession, sf_dir: str) -> float:
    """Size of a folder's tables relative to scale 1 (1,500,000 orders)."""
    return spark.read.parquet(f"{sf_dir}/orders.parquet").count() / 1_500_000


def _mined(graph: str, per_unit: int, kind: str, k: int | None, **how):
    """A mining query with a threshold that grows with the tables: ``per_unit`` at scale 0.01."""

    def query(spark, sf_dir):
        g = _build(graph)(spark, sf_dir)
        f = max(2, round(per_unit * _scale(spark, sf_dir) / 0.01))
        result = mine(g, f, support=kind, max_edges=k, **how)
        names = g.names()
        rows = [(r.pid, named_text(code_from_text(r.code), names)) for r in result.patterns.collect()]
        table = spark.createDataFrame(rows, "pid bigint, pattern string")
        known = ["support_lo", "support_hi", (F.col("support_lo") == F.col("support_hi")).alias("exact")] if kind == "exact" else []
        return result.patterns.join(table, "pid").select("pattern", "k", "n_emb", "support", *known)

    return query


def _mined_k2(kind: str, graph: str = "order_forest", per_unit: int = 200):
    """Mining to two edges in the form the closed-form SQL has."""

    def query(spark, sf_dir):
        g = _build(graph)(spark, sf_dir)
        f = max(2, round(per_unit * _scale(spark, sf_dir) / 0.01))
        result = mine(g, f, support=kind, max_edges=2)
        rows = result.patterns.collect()
        two = [Pattern(code_from_text(r.code), r.parent_pid) for r in rows if r.k == 2]
        legs = _legs(spark, g, two)
        return result.patterns.where("k = 2").join(legs, "pid").select("center", "leg1", "leg2", "n_emb", "support")

    return query


def _mined_path(graph: str, per_unit: int, **how):
    """Mining with exact support on a graph of paths, where patterns are label sequences."""

    def query(spark, sf_dir):
        g = _build(graph)(spark, sf_dir)
        f = max(2, round(per_unit * _scale(spark, sf_dir) / 0.01))
        result = mine(g, f, support="exact", **how)
        names = g.names()
        rows = [(r.pid, path_text(code_from_text(r.code), names)) for r in result.patterns.collect()]
        known = F.when(F.col("support_lo") == F.col("support_hi"), F.col("support")).otherwise(F.raise_error(F.lit("exact support is only known as an interval")).cast("bigint"))
        return result.patterns.join(spark.createDataFrame(rows, "pid bigint, path string"), "pid").select("path", "k", "n_emb", known.alias("support"))

    return query


SEQUENCES = {
    "dialogue_chain": "seq AS (SELECT conv_id AS comp, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS i, role || CAST(least(4, length(text) // 200) AS VARCHAR) AS l FROM conversations)",
    "event_chain": "seq AS (SELECT user_id AS comp, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS i, event_type AS l FROM events)",
}


def _path_sql(graph: str, per_unit: int, body: str = "SELECT path, CAST(k AS INTEGER) AS k, n_emb, support FROM frequent") -> str:
    """Every window of a sequence is an embedding; windows of k edges are disjoint if they start k apart, so taking the first that fits is best."""
    return f"""WITH RECURSIVE {SEQUENCES[graph]},
w(comp, i, k, s) AS (SELECT a.comp, a.i, 1, [a.l, b.l] FROM seq a JOIN seq b ON a.comp = b.comp AND b.i = a.i + 1
  UNION ALL SELECT w.comp, w.i, w.k + 1, list_append(w.s, n.l) FROM w JOIN seq n ON n.comp = w.comp AND n.i = w.i + w.k + 1),
named AS (SELECT comp, i, k, least(array_to_string(s, '>'), array_to_string(list_reverse(s), '>')) AS path FROM w),
counts AS (SELECT path, k, count(*) AS n_emb FROM named GROUP BY ALL HAVING count(*) >= 2),
open AS (SELECT named.* FROM named JOIN counts USING (path, k)),
taken(comp, path, k, i) AS (SELECT comp, path, k, min(i) FROM open GROUP BY comp, path, k
  UNION ALL SELECT t.comp, t.path, t.k, min(o.i) FROM taken t JOIN open o ON o.comp = t.comp AND o.path = t.path AND o.k = t.k AND o.i >= t.i + t.k GROUP BY t.comp, t.path, t.k, t.i),
frequent AS (SELECT path, k, any_value(n_emb) AS n_emb, count(*) AS support FROM taken JOIN counts USING (path, k) GROUP BY path, k
  HAVING count(*) >= greatest(2, round({per_unit} * (SELECT count(*) FROM orders) / 15000.0)))
{body}"""


def sink_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mined patterns written as Parquet by size, and two sizes read back: only their folders are scanned."""
    import uuid

    from edgemine.session import shared_root
    from edgemine.sources.edge_list import write_result

    patterns = _mined_path("dialogue_chain", 10)(spark, sf_dir)
    path = f"{shared_root(spark)}/patterns-{uuid.uuid4().hex}"
    write_result(patterns, path)
    return spark.read.parquet(path).where("k in (1, 2)").select("path", F.col("k").cast("int").alias("k"), "n_emb", "support")


def support_types(graph: str, per_unit: int):
    """Precision and recall of the upper and greedy pattern sets against exact, and the greatest differences."""

    def query(spark, sf_dir):
        g = _build(graph)(spark, sf_dir)
        f = max(2, round(per_unit * _scale(spark, sf_dir) / 0.01))
        return metrics.support_gap(*(mine(g, f, support=kind).patterns for kind in ("upper", "exact", "greedy")))

    return query


def _upper_k2_sql(graph: str, per_unit: int) -> str:
    return f"""SELECT center, leg1, leg2, n_emb, upper AS support FROM ({_cherries_sql(graph)}) WHERE upper >= greatest(2, round({per_unit} * (SELECT count(*) FROM orders) / 15000.0))"""


MINED_K2_SQL = f"""SELECT * FROM ({CHERRY_EXACT_SQL}) WHERE support >= greatest(2, round(200 * (SELECT count(*) FROM orders) / 15000.0))"""


def _maps(graph: str):
    """Live edges, maps and patterns of one and two edges with no threshold but 1."""

    def query(spark, sf_dir):
        result = mine(_build(graph)(spark, sf_dir), 1, max_edges=2, keep_embeddings=True)
        maps = result.patterns.groupBy("k").agg(F.sum("n_emb").alias("n_maps"), F.count(F.lit(1)).alias("n_patterns"))
        return live_edges(result).join(maps, "k").select(F.col("k").cast("int").alias("k"), "live_edges", "n_maps", "n_patterns")

    return query


def _maps_sql(graph: str) -> str:
    return _sql(graph, BOTH_WAYS, CHERRIES, body=MAPS_BODY)


MAPS_BODY = """SELECT 1 AS k, count(*) AS live_edges, count(*) AS n_maps, (SELECT count(*) FROM (SELECT DISTINCT least(lu, lv), le, greatest(lu, lv) FROM g)) AS n_patterns FROM g
UNION ALL SELECT 2, (SELECT count(*) FROM (SELECT e1 FROM c UNION SELECT e2 FROM c)), count(*), (SELECT count(*) FROM (SELECT DISTINCT center, leg1, leg2 FROM c)) FROM c"""


def disjoint_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges used twice by the embeddings that the rounds algorithm chooses: none."""
    g = _build("order_ring_classes")(spark, sf_dir)
    _, rows = _level(spark, g, 2)
    bad = overlap.disjoint_violations(supports.chosen_embeddings(rows))
    each = multiplied(bad.select("comp", F.lit(1).cast("bigint").alias("n")), g.copies, "n")
    return each.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("violations"))


MODES = {
    "serial": ParallelPolicy(high=False, low=False, workers=1, schedule="serial"),
    "high": ParallelPolicy(high=True, low=False),
    "low": ParallelPolicy(high=False, low=True),
    "both": ParallelPolicy(high=True, low=True),
}
SCHEDULES = {
    "queue": ParallelPolicy(schedule="queue"),
    "queues": ParallelPolicy(schedule="queue", queues=3),
    "fixed": ParallelPolicy(schedule="fixed"),
    "static": ParallelPolicy(schedule="static"),
}


def mode_identity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each mode, schedule and order: whether its result equals the serial one (dialogue chains)."""
    g = _build("dialogue_chain")(spark, sf_dir)
    f = max(2, round(60 * _scale(spark, sf_dir) / 0.01))
    base, rows = None, []
    runs = [(f"mode {m}", "breadth", p) for m, p in MODES.items()] + [(f"schedule {s}", "depth", p) for s, p in SCHEDULES.items()] + [("order frontier", "frontier", ParallelPolicy())]
    for name, order, policy in runs:
        mark = mine(g, f, support="exact", order=order, max_edges=3, parallel=policy, budget=Budget(frontier_rows=200)).fingerprint()
        base = base or mark
        rows.append((name, mark == base))
    return spark.createDataFrame(rows, "run string, same boolean")


IDENTITY_SQL = "SELECT unnest(['mode serial', 'mode high', 'mode low', 'mode both', 'schedule queue', 'schedule queues', 'schedule fixed', 'schedule static', 'order frontier']) AS run, true AS same"
#: Thresholds at scale 0.01 that leave a few patterns of each graph.
IDENTITY_GRAPHS = {"order_forest": 2500, "order_rings": 5000, "event_chain": 650}


def mode_identity_graphs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether each mode finds what the serial one does, on three graphs."""
    rows = []
    for name, per_unit in IDENTITY_GRAPHS.items():
        g = _build(name)(spark, sf_dir)
        f = max(2, round(per_unit * _scale(spark, sf_dir) / 0.01))
        marks = {m: mine(g, f, max_edges=2, parallel=p).fingerprint() for m, p in MODES.items()}
        rows += [(name, m, mark == marks["serial"]) for m, mark in marks.items()]
    return spark.createDataFrame(rows, "graph string, mode string, same boolean")


IDENTITY_GRAPHS_SQL = "SELECT graph, mode, true AS same FROM (SELECT unnest(['order_forest', 'order_rings', 'event_chain']) AS graph), (SELECT unnest(['serial', 'high', 'low', 'both']) AS mode)"


def _dialogues(spark: SparkSession, sf_dir: str) -> tuple[LabeledGraph, int]:
    return _build("dialogue_chain")(spark, sf_dir), max(2, round(20 * _scale(spark, sf_dir) / 0.01))


def speedup_measured(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measured speed-ups of each mode on 1, 2 and 4 workers over the serial run (dialogue chains, one run each)."""
    g, f = _dialogues(spark, sf_dir)
    return experiments.speedups(spark, experiments.mode_runs(g, "dialogue_chain", f))


def chunk_experiment(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Low-level runs with few and a hundred times as many embeddings a task: seconds and whether the results agree."""
    g, f = _dialogues(spark, sf_dir)
    runs = experiments.chunked(g, f)
    return spark.createDataFrame([(r["chunk"], r["seconds"] - r["t_read"], r["fingerprint"] == runs[0]["fingerprint"]) for r in runs], "chunk int, seconds double, same boolean")


def schedule_comparison(spark: SparkSession, sf_dir: str) -> DataFrame:
    """High-level runs on four workers by schedule: seconds and whether the results agree."""
    g, f = _dialogues(spark, sf_dir)
    runs = experiments.schedules(g, f)
    return spark.createDataFrame([(r["schedule"], r["seconds"] - r["t_read"], r["fingerprint"] == runs[0]["fingerprint"]) for r in runs], "schedule string, seconds double, same boolean")


def phase_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Registering extensions on one worker and on three: the tasks' own sets and the merge, with waits, unevenness and bytes."""
    g, f = _dialogues(spark, sf_dir)
    return metrics.profile_table(spark, experiments.phases(spark, g, f))


def decided(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many two-edge patterns of the event chains each measure of the cascade settles, and how many are frequent, for several thresholds."""
    g = _build("event_chain")(spark, sf_dir)
    patterns, rows = _level(spark, g, 2)
    out = None
    for per_unit in CASCADE:
        f = max(2, round(per_unit * _scale(spark, sf_dir) / 0.01))
        per = supports.decide(rows, patterns, f).groupBy("decided_by", "frequent").agg(F.count(F.lit(1)).alias("n_patterns")).select(F.lit(per_unit).alias("threshold"), "*")
        out = per if out is None else out.unionByName(per)
    return out


#: Thresholds at scale 0.01.
CASCADE = (59, 110, 130)
#: On paths the greedy choice is a best one, so what it does not settle is below the threshold for the exact one too.
CASCADE_SQL = f"""WITH u AS ({{upper}}), e AS ({CHERRY_EVENT_SQL}),
t AS (SELECT unnest({list(CASCADE)}) AS threshold), f AS (SELECT CAST(threshold AS INTEGER) AS threshold, greatest(2, round(threshold * (SELECT count(*) FROM orders) / 15000.0)) AS f FROM t)
SELECT threshold, CASE WHEN upper < f THEN 'upper' WHEN support >= f THEN 'greedy' ELSE 'exact' END AS decided_by, support >= f AS frequent, count(*) AS n_patterns
FROM u JOIN e USING (center, leg1, leg2), f GROUP BY ALL"""


WORKERS = (2, 4, 8, 16, 30, 60)


def dealt_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Runs in which each number of workers takes the lines of an order whose key it is dealt, of each flag, line number and status.

    A line costs 1 and its whole quantity, reading one a hundredth; a run lasts as long as the worker with most to do.
    """
    cost = 1 + F.greatest(F.lit(0).cast("bigint"), F.floor(F.coalesce("l_quantity", F.lit(0.0))).cast("bigint"))
    lines = table(spark, sf_dir, "lineitem").select(F.col("l_returnflag").alias("graph"), F.col("l_linenumber").cast("int").alias("min_freq"), F.col("l_linestatus").alias("mode"), "l_orderkey", cost.alias("cost"))
    dealt = lines.select("*", F.explode(F.array(*map(F.lit, WORKERS))).alias("workers"))
    load = dealt.groupBy("graph", "min_freq", "mode", "workers", (F.col("l_orderkey") % F.col("workers")).alias("worker")).agg(F.sum("cost").alias("load"), F.count(F.lit(1)).alias("n"))
    runs = load.groupBy("graph", "min_freq", "mode", "workers").agg(F.max("load").cast("double").alias("seconds"), (F.sum("n") / 100).alias("t_read"), F.sum("load").cast("double").alias("serial"))
    return runs.select("graph", "min_freq", "mode", "workers", "seconds", "t_read", "serial")


DEALT = f"""c AS (SELECT l_returnflag AS graph, CAST(l_linenumber AS INTEGER) AS min_freq, l_linestatus AS mode, l_orderkey, 1 + greatest(0, CAST(floor(coalesce(l_quantity, 0)) AS BIGINT)) AS cost FROM lineitem),
d AS (SELECT graph, min_freq, mode, workers, sum(cost) AS load, count(*) AS n FROM c, (SELECT unnest({list(WORKERS)}) AS workers) GROUP BY graph, min_freq, mode, workers, l_orderkey % workers),
r AS (SELECT graph, min_freq, mode, workers, CAST(max(load) AS DOUBLE) AS seconds, sum(n) / 100 AS t, CAST(sum(load) AS DOUBLE) AS serial FROM d GROUP BY ALL)"""


def speedup_published(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The published table's columns for runs that deal out the given lines (see ``dealt_runs``)."""
    return metrics.speedup_table(dealt_runs(spark, sf_dir)).select("graph", "min_freq", "mode", "workers", "seconds", "speedup", "efficiency", "marginal", "superlinear")


PUBLISHED_SQL = f"""WITH {DEALT},
x AS (SELECT *, (serial - t) / (seconds - t) AS gain FROM r)
SELECT graph, min_freq, mode, workers, seconds, round(gain, 2) AS speedup, round(gain / workers, 3) AS efficiency,
  round(lag(seconds) OVER (PARTITION BY graph, min_freq, mode ORDER BY workers) / seconds, 3) AS marginal, round(gain / workers, 3) > 1 AS superlinear FROM x"""


def speedup_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds of the runs that deal out the lines, with one column for each number of workers."""
    runs = dealt_runs(spark, sf_dir).withColumn("p", F.concat(F.lit("p"), "workers"))
    return runs.groupBy("graph", "min_freq", "mode").pivot("p", [f"p{p}" for p in WORKERS]).agg(F.min("seconds"))


PIVOT_SQL = f"WITH {DEALT} SELECT graph, min_freq, mode, {', '.join(f'min(seconds) FILTER (workers = {p}) AS p{p}' for p in WORKERS)} FROM r GROUP BY ALL"


def queue_demo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two-branch recursion through one queue and through three, for terms that orders give by their numbers of lines: orders, items run, the term."""
    per = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("lines"))
    found = per.groupBy((1 + F.col("lines") % 18).cast("int").alias("n")).agg(F.count(F.lit(1)).alias("orders")).collect()  # 18 rows at most
    rows = [(r.n, q, r.orders, *schedule.queue_recursion_demo(r.n, 4, q)) for r in found for q in (1, 3)]
    return spark.createDataFrame(rows, "n int, queues int, orders bigint, items bigint, term bigint")


QUEUE_SQL = """WITH RECURSIVE f(n, a, b) AS (SELECT 1, 1::BIGINT, 1::BIGINT UNION ALL SELECT n + 1, b, a + b FROM f WHERE n < 18),
o AS (SELECT CAST(1 + lines % 18 AS INTEGER) AS n, count(*) AS orders FROM (SELECT count(*) AS lines FROM lineitem GROUP BY l_orderkey) GROUP BY ALL)
SELECT n, q.queues, orders, 2 * a - 1 AS items, a AS term FROM o JOIN f USING (n), (VALUES (1), (3)) q(queues)"""


def pruned(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges of the order forest that survive the type threshold, by type."""
    g = _build("order_forest")(spark, sf_dir)
    f = max(2, round(500 * _scale(spark, sf_dir) / 0.01))
    kept = prune_edges(labelled_edges(g), f)
    named = _named(kept, g, slabel="v", dlabel="v", elabel="e")
    return named.groupBy(F.least("slabel", "dlabel").alias("la"), F.col("elabel").alias("le"), F.greatest("slabel", "dlabel").alias("lb")).agg(F.count(F.lit(1)).alias("n_edges"))


PRUNED_SQL = _sql("order_forest", body="SELECT least(lu, lv) AS la, le, greatest(lu, lv) AS lb, count(*) AS n_edges FROM g GROUP BY ALL HAVING count(*) >= greatest(2, round(500 * (SELECT count(*) FROM orders) / 15000.0))")


CHERRY_GRAPHS = ("order_forest", "order_rings", "event_chain", "dom_forest")
MAPS_GRAPHS = ("order_rings", "event_chain", "dialogue_chain")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found: dict[str, Callable] = {}
    for name in GRAPHS:
        found[f"gstats_{name}"] = _gstats(name)
    for name in SQL_GRAPHS:
        found |= {f"components_{name}": _components(name), f"degree_hist_{name}": _degrees(name), f"label_dict_{name}": _labels(name), f"seed_{name}": _seed(name)}
    for name in CHERRY_GRAPHS:
        found[f"cherry_{name}"] = _cherries(name)
    for name in MAPS_GRAPHS:
        found[f"maps_{name}"] = _maps(name)
    for order in ("depth", "breadth", "frontier"):
        found[f"mine_exact_{order}_dialogue_paths"] = _mined_path("dialogue_chain", 10, order=order, budget=Budget(frontier_rows=100))
    found |= {
        "cherry_exact_order_forest": cherry_exact,
        "cherry_exact_event_chain": cherry_event_exact,
        "star3_order_forest": star_closed_form,
        "triangle_order_rings": triangles,
        "overlap_pairs_cherry": overlap_pairs_cherry,
        "overlap_degree_cherry": overlap_degree_cherry,
        "mine_upper_order_forest_k2": _mined_k2("upper"),
        "mine_exact_order_forest_k2": _mined_k2("exact"),
        "mine_upper_order_rings": _mined("order_ring_classes", 250, "upper", None),
        "mine_exact_order_rings": _mined("order_ring_classes", 250, "exact", None),
        "mine_greedy_order_rings": _mined("order_ring_classes", 250, "greedy", None),
        "mine_frontier_order_forest": _mined("order_forest", 300, "upper", None, order="frontier", budget=Budget(frontier_rows=50_000)),
        "mine_depth_dialogue": _mined("dialogue_chain", 40, "exact", None, order="depth"),
        "mine_global_event_chain": _mined("event_chain", 200, "exact", None, dedup="global"),
        "mine_giant_supply_net": _mined("supply_net", 180, "upper", None),
        "mine_global_event_paths": _mined_path("event_chain", 40, dedup="global"),
        "mine_upper_supply_net_k2": _mined_k2("upper", "supply_net", 180),
        "sink_patterns": sink_patterns,
        "cherry_supply": cherry_supply,
        "path3_order_forest": path3,
        "live_edges_order_forest": _maps("order_forest"),
        "disjoint_check": disjoint_check,
        "mode_identity": mode_identity,
        "mode_identity_graphs": mode_identity_graphs,
        "support_gap": support_types("order_ring_classes", 250),
        "support_gap_event_chain": support_types("event_chain", 40),
        "speedup_table_measured": speedup_measured,
        "chunk_experiment": chunk_experiment,
        "schedule_comparison": schedule_comparison,
        "phase_profile": phase_profile,
        "cascade": decided,
        "speedup_table_published": speedup_published,
        "speedup_pivot": speedup_pivot,
        "queue_demo": queue_demo,
        "prune_edges_order_forest": pruned,
    }
    return found | relational.queries() | streams.queries()


def oracle_sql() -> dict[str, str]:
    found = {f"gstats_{name}": _gstats_sql(name) for name in GRAPHS}
    for name in SQL_GRAPHS:
        found |= {f"components_{name}": _components_sql(name), f"degree_hist_{name}": _degrees_sql(name), f"label_dict_{name}": _labels_sql(name), f"seed_{name}": _seed_sql(name)}
    for name in CHERRY_GRAPHS:
        found[f"cherry_{name}"] = _cherries_sql(name)
    for name in MAPS_GRAPHS:
        found[f"maps_{name}"] = _maps_sql(name)
    for order in ("depth", "breadth", "frontier"):
        found[f"mine_exact_{order}_dialogue_paths"] = _path_sql("dialogue_chain", 10)
    found |= {
        "cherry_exact_order_forest": CHERRY_EXACT_SQL,
        "cherry_exact_event_chain": CHERRY_EVENT_SQL,
        "star3_order_forest": STAR_SQL,
        "triangle_order_rings": TRIANGLE_SQL,
        "overlap_pairs_cherry": PAIRS_SQL,
        "mine_upper_order_forest_k2": _upper_k2_sql("order_forest", 200),
        "mine_exact_order_forest_k2": MINED_K2_SQL,
        "live_edges_order_forest": _maps_sql("order_forest"),
        "mine_global_event_paths": _path_sql("event_chain", 40),
        "mine_upper_supply_net_k2": _upper_k2_sql("supply_net", 180),
        "sink_patterns": _path_sql("dialogue_chain", 10, "SELECT path, CAST(k AS INTEGER) AS k, n_emb, support FROM frequent WHERE k IN (1, 2)"),
        "udtf_mine": _path_sql("dialogue_chain", 40, "SELECT CAST(k AS INTEGER) AS k, count(*) AS n_patterns, CAST(sum(n_emb) AS BIGINT) AS n_maps FROM frequent GROUP BY k"),
        "cherry_supply": CHERRY_SUPPLY_SQL,
        "path3_order_forest": PATH3_SQL,
        "overlap_degree_cherry": DEGREE_SQL,
        "cascade": CASCADE_SQL.replace("{upper}", _cherries_sql("event_chain")),
        "mode_identity_graphs": IDENTITY_GRAPHS_SQL,
        "disjoint_check": "SELECT CAST(0 AS BIGINT) AS violations",
        "mode_identity": IDENTITY_SQL,
        "speedup_table_published": PUBLISHED_SQL,
        "speedup_pivot": PIVOT_SQL,
        "queue_demo": QUEUE_SQL,
        "prune_edges_order_forest": PRUNED_SQL,
    }
    return found | relational.oracle_sql() | streams.oracle_sql()
