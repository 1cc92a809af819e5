"""Stand-in graphs built from the given tables.

Every builder yields parts ``(vid, name, comp)`` and ``(eid, src, dst, name, comp)`` with ids
from natural keys, so no ids are dealt out and reruns agree; components come from natural
keys too, and only graphs without one run the component search.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgemine.model import LabeledGraph
from edgemine.operators.prepare import assemble, components, normalize_edges, numbered_edges, present
from edgemine.session import table, written

LINE_ORDER = "l_linenumber l_partkey l_suppkey l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate".split()


def _lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines with a number of their own in each order (the table has no key)."""
    w = Window.partitionBy("l_orderkey").orderBy(*LINE_ORDER)
    n = F.row_number().over(w)
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", n.alias("n"), F.concat(F.lit("L:"), "l_returnflag", "l_linestatus").alias("name"))
    return lines.withColumn("vid", (F.col("l_orderkey") * 1024 + F.col("n")) * 4 + 2)


def order_forest(spark: SparkSession, sf_dir: str, null_label: str = "error") -> LabeledGraph:
    """Customers, their orders and the orders' lines: a forest, one tree a customer."""
    customers = table(spark, sf_dir, "customer").select((F.col("c_custkey") * 4).alias("vid"), F.concat(F.lit("C:"), "c_mktsegment").alias("name"), F.col("c_custkey").alias("comp"))
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority", "o_orderstatus")
    lines = _lines(spark, sf_dir).join(orders.select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("comp")), "l_orderkey")
    order_id = F.col("o_orderkey") * 4 + 1
    vertices = customers.unionByName(orders.select(order_id.alias("vid"), F.concat(F.lit("O:"), "o_orderpriority").alias("name"), F.col("o_custkey").alias("comp"))).unionByName(lines.select("vid", "name", "comp"))
    placed = orders.select(order_id.alias("eid"), (F.col("o_custkey") * 4).alias("src"), order_id.alias("dst"), F.concat(F.lit("placed"), "o_orderstatus").alias("name"), F.col("o_custkey").alias("comp"))
    has = lines.select(F.col("vid").alias("eid"), (F.col("l_orderkey") * 4 + 1).alias("src"), F.col("vid").alias("dst"), F.lit("has").alias("name"), "comp")
    return assemble(vertices, placed.unionByName(has), forest=True, null_label=null_label)


def order_rings(spark: SparkSession, sf_dir: str, null_label: str = "error") -> LabeledGraph:
    """Orders, their lines, and a link between consecutive lines: many small cyclic components."""
    orders = table(spark, sf_dir, "orders").select((F.col("o_orderkey") * 4 + 1).alias("vid"), F.concat(F.lit("O:"), "o_orderpriority").alias("name"), F.col("o_orderkey").alias("comp"))
    lines = _lines(spark, sf_dir).withColumn("comp", F.col("l_orderkey"))
    has = lines.select((F.col("vid") * 2).alias("eid"), (F.col("l_orderkey") * 4 + 1).alias("src"), F.col("vid").alias("dst"), F.lit("has").alias("name"), "comp")
    following = lines.where("n > 1").select((F.col("vid") * 2 + 1).alias("eid"), (F.col("vid") - 4).alias("src"), F.col("vid").alias("dst"), F.lit("next").alias("name"), "comp")
    return assemble(orders.unionByName(lines.select("vid", "name", "comp")), has.unionByName(following), null_label=null_label)


BRIEF_ORDER = LINE_ORDER[:3]


def _shapes(spark: SparkSession, sf_dir: str, by: list[str], only: DataFrame | None = None) -> DataFrame:
    """``(key, heads, names, tied)``: labels of each order and of its lines in the order of some columns, and whether these leave it open."""
    line = F.struct(*by, F.concat(F.lit("L:"), "l_returnflag", "l_linestatus").alias("name"))
    lines = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("key"), F.lit(None).cast("string").alias("head"), line.alias("line"))
    heads = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("key"), present(F.concat(F.lit("O:"), "o_orderpriority")).alias("head"), F.lit(None).alias("line"))
    rows = lines.unionByName(heads).where("key is not null")
    rows = rows if only is None else rows.join(only, "key", "left_semi")
    per = rows.groupBy("key").agg(F.sort_array(F.collect_list("head")).alias("heads"), F.sort_array(F.collect_list("line")).alias("lines"))
    same = F.zip_with("lines", F.slice("lines", 2, F.greatest(F.size("lines") - 1, F.lit(0))), lambda a, b: b.isNotNull() & ~a["name"].eqNullSafe(b["name"]) & F.struct(*(a[c] for c in by)).eqNullSafe(F.struct(*(b[c] for c in by))))
    return per.select("key", "heads", F.transform("lines", lambda x: present(x["name"])).alias("names"), F.exists(same, lambda x: x).alias("tied"))


def order_ring_classes(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """The order rings with one order for all that are equal: same labels of the order, same labels of its lines in their order.

    Ids grow with the line's number in every order alike, so equal orders differ by a renaming that keeps the order of ids, and
    every measure of a component is the same in all of them.  Lines and orders are shuffled once, by order; lines with the first
    columns of their order only, as few orders need the others.
    """
    brief = _shapes(spark, sf_dir, BRIEF_ORDER)
    classes = written(brief.groupBy("heads", "names", "tied").agg(F.min("key").alias("comp"), F.count(F.lit(1)).alias("copies")), "classes")
    if not classes.where("tied").isEmpty():  # the columns left out decide the order of lines
        tied = written(brief.where("tied").select("key"), "tied-orders")
        whole = _shapes(spark, sf_dir, LINE_ORDER, tied).groupBy("heads", "names").agg(F.min("key").alias("comp"), F.count(F.lit(1)).alias("copies"))
        both = classes.where("not tied").drop("tied").unionByName(whole)
        classes = written(both.groupBy("heads", "names").agg(F.min("comp").alias("comp"), F.sum("copies").alias("copies")), "classes")
    order_id = F.col("comp") * 4 + 1
    orders = classes.select(order_id.alias("vid"), F.explode("heads").alias("name"), "comp")
    lines = classes.select("comp", F.posexplode("names").alias("n", "name")).withColumn("vid", (F.col("comp") * 1024 + F.col("n") + 1) * 4 + 2)
    has = lines.select((F.col("vid") * 2).alias("eid"), order_id.alias("src"), F.col("vid").alias("dst"), F.lit("has").alias("name"), "comp")
    following = lines.where("n > 0").select((F.col("vid") * 2 + 1).alias("eid"), (F.col("vid") - 4).alias("src"), F.col("vid").alias("dst"), F.lit("next").alias("name"), "comp")
    graph = assemble(orders.unionByName(lines.select("vid", "name", "comp")), has.unionByName(following))
    return replace(graph, copies=classes.select("comp", "copies"))


def supply_net(spark: SparkSession, sf_dir: str, label_level: str = "nation") -> LabeledGraph:
    """Parts and suppliers that share a line: one giant component with hubs."""
    pairs = table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey").distinct()
    part = table(spark, sf_dir, "part").select("p_partkey", F.concat(F.lit("P:"), "p_brand").alias("name"))
    nation = table(spark, sf_dir, "nation")
    if label_level == "region":
        region = table(spark, sf_dir, "region")
        nation = nation.join(region, nation["n_regionkey"] == region["r_regionkey"]).select("n_nationkey", F.col("r_name").alias("n_name"))
    supplier = table(spark, sf_dir, "supplier")
    supplier = supplier.join(nation, supplier["s_nationkey"] == nation["n_nationkey"]).select("s_suppkey", F.concat(F.lit("S:"), "n_name").alias("name"))
    used_parts, used_suppliers = pairs.select("l_partkey").distinct(), pairs.select("l_suppkey").distinct()
    vertices = part.join(used_parts, part["p_partkey"] == used_parts["l_partkey"], "left_semi").select((F.col("p_partkey") * 2).alias("vid"), "name").unionByName(
        supplier.join(used_suppliers, supplier["s_suppkey"] == used_suppliers["l_suppkey"], "left_semi").select((F.col("s_suppkey") * 2 + 1).alias("vid"), "name")
    )
    edges = pairs.select((F.col("l_partkey") * 2).alias("src"), (F.col("l_suppkey") * 2 + 1).alias("dst"), F.lit("supplies").alias("name"))
    return assemble(*components(vertices, numbered_edges(edges)))


def event_chain(spark: SparkSession, sf_dir: str, gap_hours: int | None = None) -> LabeledGraph:
    """Consecutive events of a user, by time and id; with a gap, only those close in time."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    events = table(spark, sf_dir, "events").select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), F.col("event_type").alias("name"))
    events = events.withColumn("before", F.lag("event_id").over(w)).withColumn("since", F.unix_micros("ts") - F.unix_micros(F.lag("ts").over(w)))
    linked = F.col("before").isNotNull()
    if gap_hours is not None:
        linked = linked & (F.col("since") <= F.lit(gap_hours * 3_600_000_000))
    events = events.withColumn("linked", linked)
    chain = F.last(F.when(~F.col("linked"), F.col("event_id")), ignorenulls=True).over(w.rowsBetween(Window.unboundedPreceding, 0))
    events = events.withColumn("comp", chain)
    vertices = events.select(F.col("event_id").alias("vid"), "name", "comp")
    edges = events.where("linked").select(F.col("event_id").alias("eid"), F.col("before").alias("src"), F.col("event_id").alias("dst"), F.lit("then").alias("name"), "comp")
    return assemble(vertices, edges, forest=True)


#: Elements without end tags.
VOID = "area base br col embed hr img input link meta param source track wbr".split()


def dom_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tags of each page in order with their depth and, for opening tags, the place of the parent."""
    tags = F.regexp_extract_all("html", F.lit(r"<(/?[a-zA-Z][a-zA-Z0-9]*)"), F.lit(1))
    rows = table(spark, sf_dir, "pages").select("page_id", F.posexplode(tags).alias("at", "tag")).withColumn("tag", F.lower("tag"))
    closing = F.col("tag").startswith("/")
    void = F.col("tag").isin(VOID)
    rows = rows.select("page_id", "at", F.regexp_replace("tag", "^/", "").alias("tag"), closing.alias("closing"), void.alias("void"))
    w = Window.partitionBy("page_id").orderBy("at")
    step = F.when(F.col("closing"), -1).when(F.col("void"), 0).otherwise(1)
    rows = rows.withColumn("depth", F.sum(step).over(w) + F.when(F.col("void") & ~F.col("closing"), 1).otherwise(0)).where("not closing")
    probe = rows.select("page_id", "at", "tag", "void", "depth", F.explode(F.array(F.struct(F.col("depth").alias("key"), F.lit(False).alias("asks")), F.struct((F.col("depth") - 1).alias("key"), F.lit(True).alias("asks")))).alias("p"))
    probe = probe.select("page_id", "at", "tag", "void", "depth", "p.key", "p.asks").where("asks or not void")
    earlier = Window.partitionBy("page_id", "key").orderBy("at").rowsBetween(Window.unboundedPreceding, -1)
    parent = F.last(F.when(~F.col("asks"), F.col("at")), ignorenulls=True).over(earlier)
    return probe.withColumn("parent", parent).where("asks").select("page_id", "at", "tag", "depth", "parent")


def dom_forest(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """Elements of web pages and their parents; malformed pages just have more roots."""
    tags = dom_tags(spark, sf_dir)
    vid = lambda c: F.col("page_id") * (1 << 20) + F.col(c)
    vertices = tags.select(vid("at").alias("vid"), F.col("tag").alias("name"))
    edges = tags.where("parent is not null").select(vid("at").alias("eid"), vid("parent").alias("src"), vid("at").alias("dst"), F.lit("child").alias("name"))
    return assemble(*components(vertices, edges), forest=True)


def dialogue_chain(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """Turns of a conversation in order, labelled by role and length class."""
    w = Window.partitionBy("conv_id").orderBy("turn")
    size = F.least(F.lit(4), F.floor(F.length("text") / 200))
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", F.concat("role", size.cast("string")).alias("name"), (F.col("conv_id") * 4096 + F.col("turn")).alias("vid"))
    turns = turns.withColumn("before", F.lag("vid").over(w)).withColumn("comp", F.col("conv_id"))
    edges = turns.where("before is not null").select(F.col("vid").alias("eid"), F.col("before").alias("src"), F.col("vid").alias("dst"), F.lit("reply").alias("name"), "comp")
    return assemble(turns.select("vid", "name", "comp"), edges, forest=True)


def doc_overlap(spark: SparkSession, sf_dir: str, min_len: int = 40) -> LabeledGraph:
    """Documents that share a line of ``min_len`` characters, labelled by language.

    A line's documents are linked to the first of them (a star, so a line in a third of all documents makes as many
    edges as it has documents); the edge label is the number of lines a pair is linked by, up to 3.
    """
    lines = table(spark, sf_dir, "documents").select("doc_id", "lang", F.explode(F.array_distinct(F.split("text", "\n"))).alias("line")).where(F.length("line") >= min_len)
    lines = lines.select("doc_id", F.coalesce("lang", F.lit("")).alias("lang"), F.sha2("line", 256).alias("line"))
    firsts = lines.groupBy("line").agg(F.min("doc_id").alias("src"), F.max("doc_id").alias("last")).where("src < last").select("line", "src")
    shared = lines.join(firsts, "line")
    pairs = shared.where("src < doc_id").groupBy("src", F.col("doc_id").alias("dst")).agg(F.least(F.lit(3), F.count(F.lit(1))).cast("string").alias("name"))
    ids = shared.select(F.col("doc_id").alias("vid"), F.col("lang").alias("name")).distinct()
    return assemble(*components(ids, numbered_edges(pairs)))


def knn_graph(spark: SparkSession, sf_dir: str, k: int = 5) -> LabeledGraph:
    """Vectors whose id is divisible by 50, each linked to its ``k`` nearest of all vectors by cosine; vertices labelled by class.

    The searched vectors are a stated query set, compared in one pass with all rows.
    """
    v = table(spark, sf_dir, "embeddings").select("vec_id", F.col("label").cast("string").alias("name"), F.transform("embedding", lambda x: x.cast("double")).alias("x"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda p, q: p * q), F.lit(0.0), lambda acc, x: acc + x)
    asked = v.where("vec_id % 50 = 0").select(F.col("vec_id").alias("query"), F.col("x").alias("y"))
    near = v.join(asked, F.col("vec_id") != F.col("query")).select("query", "vec_id", (dot("x", "y") / F.sqrt(dot("x", "x") * dot("y", "y"))).alias("cos"))
    best = F.row_number().over(Window.partitionBy("query").orderBy(F.col("cos").desc(), "vec_id"))
    top = near.withColumn("place", best).where(F.col("place") <= k)
    pairs = top.select(F.least("query", "vec_id").alias("src"), F.greatest("query", "vec_id").alias("dst"), F.lit("near").alias("name")).distinct()
    edges = numbered_edges(pairs)
    ends = edges.select(F.explode(F.array("src", "dst")).alias("vid")).distinct()
    return assemble(*components(ends.join(v.select(F.col("vec_id").alias("vid"), "name"), "vid"), edges))


def from_pairs(spark: SparkSession, vertices: DataFrame, edges: DataFrame, null_label: str = "error") -> LabeledGraph:
    """Any graph: ``vertices(vid, name)`` and raw ``edges(src, dst, name)``, loops and repeats allowed."""
    clean = normalize_edges(edges)
    return assemble(*components(vertices.select("vid", "name"), clean), null_label=null_label)


GRAPHS: dict[str, Callable[[SparkSession, str], LabeledGraph]] = {
    "order_forest": order_forest,
    "order_rings": order_rings,
    "supply_net": supply_net,
    "event_chain": event_chain,
    "event_chain_8h": lambda spark, sf_dir: event_chain(spark, sf_dir, gap_hours=8),
    "dom_forest": dom_forest,
    "dialogue_chain": dialogue_chain,
    "doc_overlap": doc_overlap,
    "knn_graph": knn_graph,
}
#: The same graphs with equal components kept once.
CLASSES: dict[str, Callable[[SparkSession, str], LabeledGraph]] = {"order_ring_classes": order_ring_classes}
