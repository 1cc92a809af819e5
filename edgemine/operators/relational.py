"""Relational operators around the miner, one query each, with their SQL."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgemine.session import table


def scan_parquet(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Column pruning and a filter that reaches the scan."""
    return table(spark, sf_dir, "orders").where(F.col("o_orderpriority") == "1-URGENT").select("o_orderkey", "o_custkey")


def filter_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").where(F.col("l_returnflag").isin("R", "A") & F.col("l_linenumber").between(1, 3)).groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


def join_broadcast_dict(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A dictionary joined to its users: broadcast by the planner where its files are small enough, by shuffle else."""
    nation = table(spark, sf_dir, "nation")
    return table(spark, sf_dir, "supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n_suppliers"))


def join_incidence(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two-step walks order - part - order counted by priorities: a shuffle join of pre-aggregated sides."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_orderpriority").alias("p"))
    per = lines.join(orders, "l_orderkey").groupBy("l_partkey", "p").agg(F.count(F.lit(1)).alias("n"))
    other = per.select("l_partkey", F.col("p").alias("q"), F.col("n").alias("m"))
    return per.join(other, "l_partkey").groupBy("p", "q").agg(F.sum(F.col("n") * F.col("m")).alias("walks"))


def join_theta_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of regions' nations in name order: a theta join of a fixed small table."""
    n = table(spark, sf_dir, "nation")
    a, b = n.select(F.col("n_regionkey").alias("r"), F.col("n_name").alias("a")), n.select(F.col("n_regionkey").alias("r"), F.col("n_name").alias("b"))
    return a.join(b, "r").where("a < b").select("r", "a", "b")


def _events(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "value", "props", F.col("ts").cast("timestamp").alias("ts"))


def join_interval_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of a user's events within four hours, by types; time buckets turn the range into an equi-join."""
    width = 4 * 3600
    e = _events(spark, sf_dir).select("event_id", "user_id", "event_type", F.unix_micros("ts").alias("t")).withColumn("bucket", F.floor(F.col("t") / (width * 1_000_000)))
    later = e.select("user_id", F.col("event_id").alias("id2"), F.col("event_type").alias("type2"), F.col("t").alias("t2"), F.explode(F.array(F.col("bucket"), F.col("bucket") - 1)).alias("bucket"))
    met = e.join(later, ["user_id", "bucket"]).where((F.col("t2") > F.col("t")) & (F.col("t2") - F.col("t") <= width * 1_000_000))
    return met.groupBy("event_type", "type2").agg(F.count(F.lit(1)).alias("n"))


def asof_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last click before each purchase of a user, by a window instead of a join."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    e = _events(spark, sf_dir).withColumn("click_id", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w))
    return e.where(F.col("event_type") == "purchase").select("event_id", "click_id")


def semi_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    returned = table(spark, sf_dir, "lineitem").where(F.col("l_returnflag") == "R").select(F.col("l_orderkey").alias("o_orderkey"))
    return table(spark, sf_dir, "orders").join(returned, "o_orderkey", "left_semi").groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


def anti_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id", "left_anti").groupBy("lang").agg(F.count(F.lit(1)).alias("n"))


def label_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every pair of vertex labels with its number of placed edges, zero included: label sets of a handful of rows crossed, then an outer join."""
    c, o = table(spark, sf_dir, "customer"), table(spark, sf_dir, "orders")
    found = o.join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment", "o_orderstatus").agg(F.count(F.lit(1)).alias("n"))
    every = c.select("c_mktsegment").distinct().crossJoin(o.select("o_orderstatus").distinct())
    return every.join(found, ["c_mktsegment", "o_orderstatus"], "left").select("c_mktsegment", "o_orderstatus", F.coalesce("n", F.lit(0)).alias("n"))


def register_agg(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Partial sets in the tasks, merged by key."""
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("l_suppkey").alias("suppliers"))


def collect_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sorted set of parts of each order, as text."""
    parts = F.array_join(F.transform(F.array_sort(F.collect_set("l_partkey")), lambda x: x.cast("string")), ",")
    return table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(parts.alias("parts"))


def representative_embedding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.min_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("first_order"), F.max("o_orderkey").alias("greatest"), F.count_if(F.col("o_orderstatus") == "F").alias("finished"))


def distinct_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey").distinct().groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n_parts"))


def _types(spark, sf_dir):
    c, o = table(spark, sf_dir, "customer"), table(spark, sf_dir, "orders")
    return o.join(c, F.col("o_custkey") == F.col("c_custkey")).select(F.col("c_mktsegment").alias("la"), F.col("o_orderstatus").alias("le"), F.col("o_orderpriority").alias("lb"))


def types_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _types(spark, sf_dir).cube("la", "le", "lb").agg(F.count(F.lit(1)).alias("n"))


def types_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _types(spark, sf_dir).rollup("la", "le", "lb").agg(F.count(F.lit(1)).alias("n"))


def types_gsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = _types(spark, sf_dir)
    return df.groupingSets([[F.col("la")], [F.col("le"), F.col("lb")]], "la", "le", "lb").agg(F.count(F.lit(1)).alias("n"))


def top_patterns_per_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = _types(spark, sf_dir).groupBy("la", "le", "lb").agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("le").orderBy(F.col("n").desc(), "la", "lb")
    return n.withColumn("place", F.row_number().over(w)).where("place <= 3").select("le", "la", "lb", "n", "place")


def event_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return _events(spark, sf_dir).select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"), F.sum(F.lit(1).cast("long")).over(w.rowsBetween(-2, 0)).alias("frame"))


def tag_depth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many elements of each tag lie at each depth."""
    from edgemine.sources.builders import dom_tags

    return dom_tags(spark, sf_dir).groupBy("tag", "depth").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("parent").isNull()).alias("roots"))


def topk_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ten most frequent types: the limit is the feature."""
    return _types(spark, sf_dir).groupBy("la", "le", "lb").agg(F.count(F.lit(1)).alias("n")).orderBy(F.col("n").desc(), "la", "le", "lb").limit(10)


def result_diff(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders")
    a = o.where(F.col("o_orderstatus") == "F").select("o_custkey").distinct()
    b = o.where(F.col("o_orderpriority") == "1-URGENT").select("o_custkey").distinct()
    sides = [("both", a.intersect(b)), ("first", a.exceptAll(b)), ("second", b.exceptAll(a))]
    out = None
    for name, df in sides:
        part = df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("side"), "n")
        out = part if out is None else out.union(part)
    return out


def gap_hist(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    gap = F.floor((F.unix_micros("ts") - F.unix_micros(F.lag("ts").over(w))) / 3_600_000_000)
    return _events(spark, sf_dir).select(gap.alias("hours")).where("hours is not null").groupBy("hours").agg(F.count(F.lit(1)).alias("n"))


def cosine_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three nearest vectors of every vector whose id is divisible by 50, against all rows."""
    v = table(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("x"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda p, q: p * q), F.lit(0.0), lambda acc, x: acc + x)
    asked = v.where("vec_id % 50 = 0").select(F.col("vec_id").alias("query"), F.col("x").alias("y"))
    met = v.join(asked, F.col("vec_id") != F.col("query")).select("query", "vec_id", (dot("x", "y") / F.sqrt(dot("x", "x") * dot("y", "y"))).alias("cos"))
    w = Window.partitionBy("query").orderBy(F.col("cos").desc(), "vec_id")
    return met.withColumn("place", F.row_number().over(w)).where("place <= 3").select("query", "place", "vec_id")


def array_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.array_sort(F.collect_set("l_suppkey")).alias("s"), F.array_sort(F.collect_set(F.col("l_partkey") % 10)).alias("p"))
    return parts.select(
        "l_orderkey",
        F.size("s").alias("n"),
        F.array_contains("s", F.lit(1).cast("long")).alias("has_one"),
        F.size(F.array_except("s", "p")).alias("n_except"),
        F.size(F.array_union("s", "p")).alias("n_union"),
        F.arrays_overlap("s", "p").alias("overlap"),
        F.aggregate("s", F.lit(0).cast("long"), lambda acc, x: acc + x).alias("total"),
    )


def props_label(spark: SparkSession, sf_dir: str) -> DataFrame:
    k = F.from_json("props", "k long")["k"]
    return _events(spark, sf_dir).groupBy("event_type", k.alias("k")).agg(F.count(F.lit(1)).alias("n"))


def pattern_lineage(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The root and the depth of every event in its chain (events of a user, every event after its predecessor; a root is its own, at 0)."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return _events(spark, sf_dir).select("event_id", (F.row_number().over(w) - 1).alias("steps"), F.first("event_id").over(w).alias("ancestor"))


def sample_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two-edge embeddings of the order forest estimated from one component in ten, beside the true number."""
    from edgemine.operators.prepare import incidence
    from edgemine.sources.builders import order_forest

    d = incidence(order_forest(spark, sf_dir)).groupBy("comp", "vid").agg(F.count(F.lit(1)).alias("d"))
    n = F.sum(F.expr("d * (d - 1) div 2"))
    sampled = F.sum(F.when(F.pmod(F.xxhash64("comp"), F.lit(10)) == 0, F.expr("d * (d - 1) div 2")).otherwise(0)) * 10
    return d.agg(n.alias("n_emb"), sampled.alias("estimate"))


def udf_code(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Canonical codes of one-edge descriptors by an Arrow UDF over the distinct ones."""
    @F.pandas_udf("string")
    def code(a: pd.Series, e: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([f"0,1,{min(x, z)},{y},{max(x, z)}" for x, y, z in zip(a, e, b, strict=True)])

    kinds = _types(spark, sf_dir).groupBy("la", "le", "lb").agg(F.count(F.lit(1)).alias("n"))
    return kinds.select(code("la", "le", "lb").alias("code"), "n")


def roundtrip_edge_list(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The dialogue chains written as text records, read back, and compared: rows that differ."""
    from edgemine.sources.builders import dialogue_chain
    from edgemine.sources.edge_list import read_text, text_of, write_lines

    g = dialogue_chain(spark, sf_dir)
    path = write_lines(text_of(g))
    v, e = read_text(spark, path)
    names = g.labels.where("kind = 'v'").select(F.col("label").alias("vlabel"), "name")
    mine = g.vertices.join(names, "vlabel").select("vid", "name")
    bad = mine.exceptAll(v.select("vid", "name")).agg(F.count(F.lit(1)).alias("n_vertices"))
    return bad.crossJoin(g.edges.select("src", "dst").exceptAll(e.select("src", "dst")).agg(F.count(F.lit(1)).alias("n_edges")))  # one row each


def udtf_mine(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Frequent patterns of any size of the dialogue chains, mined by a table function over each component and added up, by size."""
    from edgemine.plans.sqlapi import register
    from edgemine.sources.builders import GRAPHS
    from edgemine.workloads import _scale

    register(spark)
    f = max(2, round(40 * _scale(spark, sf_dir) / 0.01))
    from edgemine.operators.prepare import labelled_edges

    labelled_edges(GRAPHS["dialogue_chain"](spark, sf_dir)).createOrReplaceTempView("edgemine_edges")
    mined = "SELECT code, any_value(k) AS k, sum(n_emb) AS n_emb, sum(support) AS support FROM mine_patterns(TABLE(SELECT comp, eid, src, dst, slabel, elabel, dlabel FROM edgemine_edges) PARTITION BY (comp), 1000000) GROUP BY code"
    return spark.sql(f"SELECT k, count(*) AS n_patterns, sum(n_emb) AS n_maps FROM ({mined}) WHERE support >= {f} GROUP BY k")


def source_labeled_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The dialogue chains written as text records and read back by the data source of this package: rows by label."""
    from edgemine.sources.builders import dialogue_chain
    from edgemine.sources.datasource import register
    from edgemine.sources.edge_list import text_of, write_lines

    register(spark)
    path = write_lines(text_of(dialogue_chain(spark, sf_dir)))
    v = spark.read.format("labeled_graph").option("part", "vertices").load(path).select(F.lit("v").alias("kind"), "name")
    e = spark.read.format("labeled_graph").option("part", "edges").load(path).select(F.lit("e").alias("kind"), "name")
    return v.unionByName(e).groupBy("kind", "name").agg(F.count(F.lit(1)).alias("n"))


def line_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The vertex number of every order line, from its place in the order."""
    from edgemine.sources.builders import _lines

    return _lines(spark, sf_dir).select("l_orderkey", "n", "vid", "name")


#: Elements of the pages with their depth and parent: an opening tag lies under the last one that opened one level higher.
DOM_SQL = """found AS (SELECT page_id, regexp_extract_all(html, '<(/?[a-zA-Z][a-zA-Z0-9]*)', 1) AS tags FROM pages),
each_tag AS (SELECT page_id, unnest(tags) AS raw, unnest(range(len(tags))) AS pos FROM found),
marks AS (SELECT page_id, pos, regexp_replace(lower(raw), '^/', '') AS tag, starts_with(raw, '/') AS closing,
  lower(raw) IN ('area', 'base', 'br', 'col', 'embed', 'hr', 'img', 'input', 'link', 'meta', 'param', 'source', 'track', 'wbr') AS void FROM each_tag),
levels AS (SELECT page_id, pos, tag, closing, void, sum(CASE WHEN closing THEN -1 WHEN void THEN 0 ELSE 1 END) OVER (PARTITION BY page_id ORDER BY pos) + CASE WHEN void AND NOT closing THEN 1 ELSE 0 END AS depth FROM marks),
dom AS (SELECT a.page_id, a.pos, a.tag, a.depth, (SELECT max(b.pos) FROM levels b WHERE b.page_id = a.page_id AND b.pos < a.pos AND b.depth = a.depth - 1 AND NOT b.closing AND NOT b.void) AS parent
  FROM levels a WHERE NOT a.closing)"""
TYPES_SQL = "(SELECT c_mktsegment AS la, o_orderstatus AS le, o_orderpriority AS lb FROM orders JOIN customer ON o_custkey = c_custkey)"
SQL = {
    "scan_parquet": "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderpriority = '1-URGENT'",
    "filter_types": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem WHERE l_returnflag IN ('R', 'A') AND l_linenumber BETWEEN 1 AND 3 GROUP BY ALL",
    "join_broadcast_dict": "SELECT n_name, count(*) AS n_suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY ALL",
    "join_incidence": """WITH a AS (SELECT l_partkey, o_orderpriority AS p, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL)
SELECT a.p, b.p AS q, CAST(sum(a.n * b.n) AS BIGINT) AS walks FROM a JOIN a b USING (l_partkey) GROUP BY ALL""",
    "join_theta_pairs": "SELECT a.n_regionkey AS r, a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_name < b.n_name",
    "join_interval_events": """SELECT a.event_type, b.event_type AS type2, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 4 HOUR GROUP BY ALL""",
    "asof_events": """SELECT event_id, click_id FROM (SELECT *, last_value(CASE WHEN event_type = 'click' THEN event_id END IGNORE NULLS) OVER
  (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS click_id FROM events) WHERE event_type = 'purchase'""",
    "semi_orders": "SELECT o_orderpriority, count(*) AS n FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_returnflag = 'R') GROUP BY ALL",
    "anti_labels": "SELECT lang, count(*) AS n FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels) GROUP BY ALL",
    "label_matrix": """SELECT a.c_mktsegment, b.o_orderstatus, (SELECT count(*) FROM orders o JOIN customer c ON o.o_custkey = c.c_custkey WHERE c.c_mktsegment = a.c_mktsegment AND o.o_orderstatus = b.o_orderstatus) AS n
FROM (SELECT DISTINCT c_mktsegment FROM customer) a, (SELECT DISTINCT o_orderstatus FROM orders) b""",
    "register_agg": "SELECT l_returnflag, l_linestatus, count(*) AS n, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY ALL",
    "collect_embeddings": "SELECT l_orderkey, string_agg(CAST(l_partkey AS VARCHAR), ',' ORDER BY l_partkey) AS parts FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) GROUP BY ALL",
    "representative_embedding": "SELECT o_custkey, first(o_orderkey ORDER BY o_orderdate, o_orderkey) AS first_order, max(o_orderkey) AS greatest, count(*) FILTER (o_orderstatus = 'F') AS finished FROM orders GROUP BY ALL",
    "distinct_edges": "SELECT l_suppkey, count(DISTINCT l_partkey) AS n_parts FROM lineitem GROUP BY ALL",
    "types_cube": f"SELECT la, le, lb, count(*) AS n FROM {TYPES_SQL} GROUP BY CUBE (la, le, lb)",
    "types_rollup": f"SELECT la, le, lb, count(*) AS n FROM {TYPES_SQL} GROUP BY ROLLUP (la, le, lb)",
    "types_gsets": f"SELECT la, le, lb, count(*) AS n FROM {TYPES_SQL} GROUP BY GROUPING SETS ((la), (le, lb))",
    "top_patterns_per_size": f"""SELECT le, la, lb, n, place FROM (SELECT *, CAST(row_number() OVER (PARTITION BY le ORDER BY n DESC, la, lb) AS INTEGER) AS place
  FROM (SELECT la, le, lb, count(*) AS n FROM {TYPES_SQL} GROUP BY ALL)) WHERE place <= 3""",
    "event_pairs": "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, CAST(count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS frame FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
    "topk_patterns": f"SELECT la, le, lb, count(*) AS n FROM {TYPES_SQL} GROUP BY ALL ORDER BY n DESC, la, le, lb LIMIT 10",
    "result_diff": """WITH a AS (SELECT DISTINCT o_custkey FROM orders WHERE o_orderstatus = 'F'), b AS (SELECT DISTINCT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT')
SELECT 'both' AS side, count(*) AS n FROM a JOIN b USING (o_custkey) UNION ALL SELECT 'first', count(*) FROM a ANTI JOIN b USING (o_custkey) UNION ALL SELECT 'second', count(*) FROM b ANTI JOIN a USING (o_custkey)""",
    "gap_hist": "SELECT CAST(floor((epoch_us(ts) - epoch_us(p)) / 3600000000) AS BIGINT) AS hours, count(*) AS n FROM (SELECT ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM events) WHERE p IS NOT NULL GROUP BY ALL",
    "cosine_topk": """SELECT query, CAST(place AS INTEGER) AS place, vec_id FROM (SELECT q.vec_id AS query, v.vec_id, row_number() OVER (PARTITION BY q.vec_id ORDER BY list_cosine_similarity(CAST(v.embedding AS DOUBLE[]), CAST(q.embedding AS DOUBLE[])) DESC, v.vec_id) AS place
  FROM embeddings q JOIN embeddings v ON q.vec_id <> v.vec_id WHERE q.vec_id % 50 = 0) WHERE place <= 3""",
    "array_ops": """WITH p AS (SELECT l_orderkey, list_sort(list_distinct(list(l_suppkey))) AS s, list_distinct(list(l_partkey % 10)) AS p FROM lineitem GROUP BY ALL)
SELECT l_orderkey, CAST(len(s) AS INTEGER) AS n, list_contains(s, 1) AS has_one, CAST(len(list_filter(s, lambda x: NOT list_contains(p, x))) AS INTEGER) AS n_except,
  CAST(len(list_distinct(list_concat(s, p))) AS INTEGER) AS n_union, list_has_any(s, p) AS overlap, CAST(list_sum(s) AS BIGINT) AS total FROM p""",
    "props_label": "SELECT event_type, CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY ALL",
    "pattern_lineage": """WITH RECURSIVE e AS (SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM events),
down(event_id, steps, ancestor) AS (SELECT event_id, 0, event_id FROM e WHERE p IS NULL
  UNION ALL SELECT e.event_id, steps + 1, ancestor FROM down JOIN e ON e.p = down.event_id)
SELECT event_id, CAST(steps AS INTEGER) AS steps, ancestor FROM down""",
    "udf_code": f"SELECT '0,1,' || least(la, lb) || ',' || le || ',' || greatest(la, lb) AS code, count(*) AS n FROM {TYPES_SQL} GROUP BY la, le, lb",
    "roundtrip_edge_list": "SELECT CAST(0 AS BIGINT) AS n_vertices, CAST(0 AS BIGINT) AS n_edges",
    "line_ids": """SELECT l_orderkey, CAST(n AS INTEGER) AS n, (l_orderkey * 1024 + n) * 4 + 2 AS vid, 'L:' || l_returnflag || l_linestatus AS name FROM
  (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS n FROM lineitem)""",
    "source_labeled_graph": """SELECT 'v' AS kind, role || CAST(least(4, length(text) // 200) AS VARCHAR) AS name, count(*) AS n FROM conversations GROUP BY ALL
UNION ALL SELECT 'e', 'reply', count(*) FROM (SELECT lag(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS p FROM conversations) WHERE p IS NOT NULL""",
    "tag_depth": f"""WITH {DOM_SQL}
SELECT t.tag, CAST(t.depth AS BIGINT) AS depth, count(*) AS n, count(*) FILTER (t.parent IS NULL) AS roots FROM dom t GROUP BY ALL""",
}


def queries() -> dict:
    found = [
        scan_parquet, filter_types, join_broadcast_dict, join_incidence, join_theta_pairs, join_interval_events, asof_events, semi_orders, anti_labels,
        label_matrix, register_agg, collect_embeddings, representative_embedding, distinct_edges, types_cube, types_rollup, types_gsets, top_patterns_per_size,
        event_pairs, tag_depth, topk_patterns, result_diff, gap_hist, cosine_topk, array_ops, props_label, pattern_lineage, sample_components, udf_code,
        roundtrip_edge_list, udtf_mine, source_labeled_graph, line_ids,
    ]
    return {q.__name__: q for q in found}


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
