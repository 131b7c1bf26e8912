"""Messages as packed trees: one row per document, nodes in document order.

Packed form: doc_id, family, labels array<string>, depths array<int>, attrs array<map<string,string>>. Everything is
built with joins, one aggregation per order and array expressions; no Python runs here.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twigsieve.runtime import table

PACKED = "doc_id bigint, family int, labels array<string>, depths array<int>, attrs array<map<string,string>>"


def node(depth: str, label: str, attrs: str | None = None) -> str:
    return f"named_struct('d', cast({depth} AS int), 'l', {label}, 'a', {attrs or 'cast(map() AS map<string,string>)'})"


def pack(rows: DataFrame, nodes: str = "nodes") -> DataFrame:
    return rows.select(
        "doc_id", "family", F.transform(nodes, lambda x: x["l"]).alias("labels"), F.transform(nodes, lambda x: x["d"]).alias("depths"), F.transform(nodes, lambda x: x["a"]).alias("attrs")
    )


def order_trees(spark: SparkSession, sf_dir: str, doc_sel: int = 50) -> DataFrame:
    """One message per order in twenty structural families; every order of the table takes part.

    root = order, invoice, shipment or ticket; below it `deal` for doc_sel of each hundred orders, else `plain`; then
    head and one of five body styles.
    """
    part = table(spark, sf_dir, "part").select("p_partkey", F.regexp_replace(F.lower("p_brand"), "#", "_").alias("brand"), F.lower("p_type").alias("type"))
    nations = table(spark, sf_dir, "nation").select("n_nationkey", F.lower("n_name").alias("nation"), "n_regionkey").join(
        F.broadcast(table(spark, sf_dir, "region").select("r_regionkey", F.replace(F.lower("r_name"), F.lit(" "), F.lit("_")).alias("region"))), F.col("n_regionkey") == F.col("r_regionkey")
    )  # 25 rows by definition
    suppliers = table(spark, sf_dir, "supplier").join(F.broadcast(nations), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", F.col("nation").alias("snation"))
    lines = (
        table(spark, sf_dir, "lineitem")
        .join(part, F.col("l_partkey") == F.col("p_partkey"))
        .join(suppliers, F.col("l_suppkey") == F.col("s_suppkey"))
        .groupBy("l_orderkey")
        .agg(
            F.sort_array(
                F.collect_list(
                    F.struct(
                        "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_shipdate", "l_discount", "l_tax", "l_linestatus",
                        F.lower("l_returnflag").alias("flag"), "brand", "type", "snation",
                    )
                )
            ).alias("lines")
        )
    )
    customers = table(spark, sf_dir, "customer").join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", F.lower("c_mktsegment").alias("segment"), "nation", "region")
    orders = table(spark, sf_dir, "orders").join(customers, F.col("o_custkey") == F.col("c_custkey"), "left").join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    orders = orders.selectExpr(
        "o_orderkey AS doc_id", "cast(o_orderkey % 20 AS int) AS family", "coalesce(lines, array()) AS lines", "segment", "nation", "region",
        "concat('pri_', substr(o_orderpriority, 1, 1)) AS pri", "concat('st_', lower(o_orderstatus)) AS status",
        "map('date', date_format(o_orderdate, 'yyyy-MM-dd'), 'total', cast(cast(round(o_totalprice * 100) AS bigint) AS string)) AS head_attrs",
        "element_at(array('order', 'invoice', 'shipment', 'ticket'), cast(o_orderkey % 4 AS int) + 1) AS root",
        f"if((o_orderkey % 100 + 7 * (o_orderkey div 100)) % 100 < {doc_sel}, 'deal', 'plain') AS wrap",
    )
    qty = "map('qty', cast(cast(x.l_quantity AS int) AS string))"
    both = "map('qty', cast(cast(x.l_quantity AS int) AS string), 'flag', x.flag)"
    each = lambda *nodes, of="lines": f"flatten(transform({of}, x -> array({', '.join(nodes)})))"
    if_lines = lambda d: f"if(size(lines) > 0, array({node(d, lit('items'))}), array())"
    lit = lambda s: f"'{s}'"
    styles = [
        f"concat(array({node('2', lit('customer'))}, {node('3', 'segment')}, {node('4', 'nation')}), {if_lines('2')}, {each(node('3', lit('line'), both), node('4', lit('part')), node('5', 'x.brand'))})",
        each(node("2", lit("line"), both), node("3", "x.type"), node("4", "x.brand"), node("5", lit("supplier")), node("6", "x.snation")),
        f"concat(array({node('2', 'status')}, {node('3', lit('customer'))}, {node('4', 'nation')}, {node('5', 'region')}), flatten(transform(array_sort(array_distinct(transform(lines, y -> y.flag))), f -> "
        f"concat(array({node('2', 'concat(' + lit('flag_') + ', f)')}), {each(node('3', lit('line'), qty), node('4', 'x.brand'), of='filter(lines, y -> y.flag = f)')}))))",
        f"concat(array({node('2', 'region')}, {node('3', 'nation')}, {node('4', lit('customer'))}, {node('5', 'segment')}, {node('6', 'pri')}), {if_lines('7')}, "
        f"{each(node('8', lit('line'), both), node('9', lit('part')), node('10', 'x.type'), node('11', 'x.brand'))})",
        f"flatten(transform(lines, (x, i) -> array({node('2 + i % 6', lit('part'))}, {node('3 + i % 6', 'x.brand')})))",
    ]
    case = " ".join(f"WHEN {k} THEN {s}" for k, s in enumerate(styles))
    top = f"array({node('0', 'root')}, {node('1', 'wrap')}, {node('2', lit('head'), 'head_attrs')}, {node('3', 'pri')})"
    return pack(orders.selectExpr("doc_id", "family", f"concat({top}, CASE family div 4 {case} END) AS nodes"))


def conversation_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """conv(turn(role_x(text value)))."""
    turns = table(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))
    body = f"flatten(transform(turns, x -> array({node('1', repr('turn'))}, {node('2', 'concat(' + repr('role_') + ', x.role)', 'map(' + repr('text') + ', coalesce(x.text, ' + repr('') + '))')})))"
    return pack(turns.selectExpr("conv_id AS doc_id", "0 AS family", f"concat(array({node('0', repr('conv'))}), {body}) AS nodes"))


def document_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc[@lang,@source,@quality,@toxic](para(line)...), one para for each line of text."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source").join(table(spark, sf_dir, "labels"), "doc_id", "left")
    attrs = "map_filter(map('lang', lang, 'source', source, 'quality', cast(quality AS string), 'toxic', cast(toxic AS string)), (k, v) -> v IS NOT NULL)"
    body = f"flatten(transform(split(coalesce(text, ''), '\\n'), x -> array({node('1', repr('para'))}, {node('2', repr('line'), 'map(' + repr('text') + ', x)')})))"
    return pack(docs.selectExpr("doc_id", "0 AS family", f"concat(array({node('0', repr('doc'), attrs)}), {body}) AS nodes"))


def event_trees(events: DataFrame) -> DataFrame:
    """event[@k,@value](type(user_u)) of each event; works on a stream, too."""
    attrs = "map('k', get_json_object(props, '$.k'), 'value', cast(value AS string))"
    return pack(events.selectExpr("event_id AS doc_id", "0 AS family", f"array({node('0', repr('event'), attrs)}, {node('1', 'event_type')}, {node('2', 'concat(' + repr('user_') + ', cast(user_id % 10 AS string))')}) AS nodes"))


def session_trees(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """session(event(type)...) of each user's sessions, a gap apart; doc_id is the first event's id."""
    s = events.groupBy("user_id", F.session_window("ts", gap)).agg(F.sort_array(F.collect_list(F.struct("ts", "event_id", "event_type"))).alias("es"))
    body = f"flatten(transform(es, x -> array({node('1', repr('event'))}, {node('2', 'x.event_type')})))"
    return pack(s.selectExpr("es[0].event_id AS doc_id", "0 AS family", f"concat(array({node('0', repr('session'))}), {body}) AS nodes"))


def explode_nodes(docs: DataFrame) -> DataFrame:
    """doc_nodes: doc_id, pre, post, last, depth, parent_pre, label, attrs, path; last is the largest pre in the subtree."""
    n = F.size("depths")
    parent = F.transform("depths", lambda d, i: F.when(d > 0, i - F.array_position(F.reverse(F.slice("depths", F.lit(1), i)), d - 1)).cast("int"))
    last = F.transform(
        "depths",
        lambda d, i: F.coalesce(
            F.get(F.filter(F.transform(F.slice("depths", i + 2, n), lambda e, j: F.when(e <= d, i + j)), lambda x: x.isNotNull()), F.lit(0)), n - 1
        ).cast("int"),
    )
    x = docs.withColumns({"parent": parent, "last": last})
    x = x.select("doc_id", F.posexplode(F.arrays_zip("labels", "depths", "parent", "last", "attrs")).alias("pre", "x"))
    return x.select(
        "doc_id", "pre", (F.col("x.last") - F.col("x.depths")).alias("post"), F.col("x.last").alias("last"), F.col("x.depths").alias("depth"), F.col("x.parent").alias("parent_pre"),
        F.col("x.labels").alias("label"), F.col("x.attrs").alias("attrs"),
    )


def leaf_paths(docs: DataFrame) -> DataFrame:
    """doc_id, paths: root-to-leaf arrays of (label, attrs) in document order, by one fold with the current path."""
    zero = F.expr("named_struct('p', cast(array() AS array<struct<l:string,a:map<string,string>>>), 'all', cast(array() AS array<array<struct<l:string,a:map<string,string>>>>))")
    items = F.transform(F.arrays_zip("labels", "depths", "attrs"), lambda x, i: F.struct(x["labels"].alias("l"), x["attrs"].alias("a"), x["depths"].alias("d"), (F.coalesce(F.get("depths", i + 1), F.lit(-1)) <= x["depths"]).alias("leaf")))

    def step(acc, x):
        p = F.concat(F.slice(acc["p"], 1, x["d"]), F.array(F.struct(x["l"].alias("l"), x["a"].alias("a"))))
        return F.struct(p.alias("p"), F.when(x["leaf"], F.concat(acc["all"], F.array(p))).otherwise(acc["all"]).alias("all"))

    return docs.select("doc_id", F.aggregate(items, zero, step)["all"].alias("paths"))
