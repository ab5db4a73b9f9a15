"""Labelled trees cut from tables: each leaf is (entity, dewey, path, value).

``entity`` is the level-1 node, ``dewey`` the code of the leaf's parent of content, ``path`` its labels from the root,
joined by ``/``.  All leaves of a table row come from one pass over it; only trees that join fact tables shuffle.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecorr.functions.store import spread

#: Ordinals of repeated children start here; those of single ones are their alphabetical rank.
MANY = 100
Leaf = tuple[str, str, str]  # path below the root, ordinals below the entity (SQL), value (SQL)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shred(rows: DataFrame, entity: str, leaves: list[Leaf]) -> DataFrame:
    """One row per leaf with content; a node without content is dropped, as it cannot affect a ranking."""
    own = F.expr(f"CAST({entity} AS BIGINT)")
    made = [
        F.struct(
            F.concat(F.array(F.lit(0).cast("bigint"), own), F.expr(f"CAST(array({where}) AS ARRAY<BIGINT>)")).alias("dewey"),
            F.lit(f"db/{path}").alias("path"),
            F.expr(f"CAST({value} AS STRING)").alias("value"),
        )
        for path, where, value in leaves
    ]
    flat = rows.select(own.alias("entity"), F.explode(F.array(*made)).alias("x")).select("entity", "x.dewey", "x.path", "x.value")
    return flat.filter(F.length(F.trim("value")) > 0)


def wrap_mixed(nodes: DataFrame, label: str = "#text") -> DataFrame:
    """Gives the text of a node that also has element children a leaf of its own below it (ordinal 0)."""
    inner = nodes.select(F.explode(F.transform(F.sequence(F.lit(1), F.size("dewey") - 1), lambda n: F.slice("dewey", 1, n))).alias("dewey")).distinct().withColumn("inner", F.lit(True))
    both = nodes.join(inner, "dewey", "left")
    return both.select(
        "entity",
        F.when(F.col("inner"), F.concat("dewey", F.array(F.lit(0).cast("bigint")))).otherwise(F.col("dewey")).alias("dewey"),
        F.when(F.col("inner"), F.concat("path", F.lit(f"/{label}"))).otherwise(F.col("path")).alias("path"),
        "value",
    )


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order lines with an ordinal of their own, as (order, line number) is not a key."""
    li = table(spark, sf_dir, "lineitem")
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")
    return li.withColumn("rn", F.row_number().over(w))


LINES_SQL = "(SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS rn FROM lineitem)"


def _people(spark: SparkSession, sf_dir: str) -> DataFrame:
    nation = table(spark, sf_dir, "nation").join(F.broadcast(table(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return table(spark, sf_dir, "customer").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))


_PEOPLE_SQL = "customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


@dataclass(frozen=True)
class Part:
    """Leaves that one joined table yields; ``sql`` is the same join for the oracle."""

    rows: Callable[[SparkSession, str], DataFrame]
    sql: str
    entity: str
    leaves: tuple[Leaf, ...]
    sql_values: tuple[str, ...] = ()  # values in the oracle's dialect, where they differ


TITLE = "array_join(slice(split(element_at(split(text, '\\n'), 1), ' '), 1, 12), ' ')"
#: What the title leaves of the first line.
REST = "array_join(slice(split(element_at(split(text, '\\n'), 1), ' '), 13, 2147483647), ' ')"
TITLE_SQL = "array_to_string(string_split(string_split(text, chr(10))[1], ' ')[1:12], ' ')"

TREES: dict[str, tuple[Part, ...]] = {
    "part": (Part(lambda s, d: table(s, d, "part"), "part", "p_partkey", (("part/brand", "1", "p_brand"), ("part/name", "2", "p_name"), ("part/size", "3", "p_size"), ("part/type", "4", "p_type"))),),
    "order": (
        Part(
            lambda s, d: table(s, d, "orders").join(_people(s, d), F.col("o_custkey") == F.col("c_custkey")),
            f"orders JOIN ({_PEOPLE_SQL}) ON o_custkey = c_custkey",
            "o_orderkey",
            (
                ("order/customer/name", "1, 1", "c_name"),
                ("order/customer/nation/name", "1, 2, 1", "n_name"),
                ("order/customer/nation/region/name", "1, 2, 2, 1", "r_name"),
                ("order/customer/segment", "1, 3", "c_mktsegment"),
                ("order/priority", "3", "o_orderpriority"),
                ("order/status", "4", "o_orderstatus"),
                ("order/year", "5", "year(o_orderdate)"),
            ),
        ),
        Part(
            lambda s, d: lines(s, d).join(table(s, d, "part"), F.col("l_partkey") == F.col("p_partkey")).join(table(s, d, "supplier").join(F.broadcast(table(s, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")), F.col("l_suppkey") == F.col("s_suppkey")),
            f"{LINES_SQL} JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey",
            "l_orderkey",
            (
                ("order/line/flag", f"{MANY} + rn, 1", "l_returnflag"),
                ("order/line/linestatus", f"{MANY} + rn, 2", "l_linestatus"),
                ("order/line/part/brand", f"{MANY} + rn, 3, 1", "p_brand"),
                ("order/line/part/name", f"{MANY} + rn, 3, 2", "p_name"),
                ("order/line/part/type", f"{MANY} + rn, 3, 3", "p_type"),
                ("order/line/supplier/name", f"{MANY} + rn, 4, 1", "s_name"),
                ("order/line/supplier/nation/name", f"{MANY} + rn, 4, 2, 1", "n_name"),
            ),
        ),
    ),
    "customer": (
        Part(_people, _PEOPLE_SQL, "c_custkey", (("customer/name", "1", "c_name"), ("customer/nation/name", "2, 1", "n_name"), ("customer/nation/region/name", "2, 2, 1", "r_name"), ("customer/segment", "4", "c_mktsegment"))),
        Part(lambda s, d: table(s, d, "orders"), "orders", "o_custkey", (("customer/order/priority", f"{MANY} + o_orderkey, 2", "o_orderpriority"), ("customer/order/status", f"{MANY} + o_orderkey, 3", "o_orderstatus"))),
        Part(
            lambda s, d: lines(s, d).join(table(s, d, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).join(table(s, d, "part"), F.col("l_partkey") == F.col("p_partkey")),
            f"{LINES_SQL} JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey",
            "o_custkey",
            (
                ("customer/order/line/flag", f"{MANY} + l_orderkey, {MANY} + rn, 1", "l_returnflag"),
                ("customer/order/line/part/brand", f"{MANY} + l_orderkey, {MANY} + rn, 2, 1", "p_brand"),
                ("customer/order/line/part/name", f"{MANY} + l_orderkey, {MANY} + rn, 2, 2", "p_name"),
                ("customer/order/line/part/type", f"{MANY} + l_orderkey, {MANY} + rn, 2, 3", "p_type"),
            ),
        ),
    ),
    "doc_flat": (Part(lambda s, d: table(s, d, "documents"), "documents", "doc_id", (("doc/body", "1", "text"), ("doc/lang", "2", "lang"), ("doc/source", "3", "source"), ("doc/title", "4", TITLE)), ("text", "lang", "source", TITLE_SQL)),),
    "conv": (Part(lambda s, d: table(s, d, "conversations"), "conversations", "conv_id", tuple((f"conversation/turn/{r}", f"{MANY} + turn, 1", f"CASE WHEN role = '{r}' THEN text END") for r in ("system", "user", "assistant"))),),
    "event": (
        Part(
            lambda s, d: table(s, d, "events"),
            "events",
            "user_id",
            (("user/event/day", f"{MANY} + event_id, 1", "date_format(ts, 'yyyy-MM-dd')"), ("user/event/k", f"{MANY} + event_id, 2", "get_json_object(props, '$.k')"), ("user/event/type", f"{MANY} + event_id, 3", "event_type")),
            ("strftime(ts, '%Y-%m-%d')", "json_extract_string(props, '$.k')", "event_type"),
        ),
    ),
    "bench": (Part(lambda s, d: table(s, d, "benchmark"), "benchmark", "item_id", (("item/text", "1", "text"),)),),
}
#: Prefixes of root-paths that occur more than once under one parent.
REPEATED = {"order": {"db/order/line"}, "customer": {"db/customer/order", "db/customer/order/line"}, "conv": {"db/conversation/turn"}, "event": {"db/user/event"}, "doc": {"db/doc/body/line"}}


def _doc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents with the body cut into lines and the labels, where there are any.

    Line 0 is what the title leaves of the first line, so that title and lines hold the whole text.
    """
    docs = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id", "left")
    top = shred(docs, "doc_id", [("doc/lang", "2", "lang"), ("doc/quality", "3", "quality"), ("doc/source", "4", "source"), ("doc/title", "5", TITLE), ("doc/toxic", "6", "toxic")])
    cut = docs.select("doc_id", F.expr(REST).alias("rest"), F.posexplode(F.split("text", "\n")).alias("n", "line"))
    body = cut.select("doc_id", "n", F.when(F.col("n") == 0, F.col("rest")).otherwise(F.col("line")).alias("line"))
    return top.unionByName(shred(body, "doc_id", [("doc/body/line", f"1, {MANY} + n", "line")]))


def leaves(spark: SparkSession, sf_dir: str, tree: str) -> DataFrame:
    """The leaves of a tree: entity, dewey, path, value."""
    if tree == "doc":
        return _doc(spark, sf_dir)
    if tree == "page":
        from treecorr.sources.markup import page_leaves

        return page_leaves(table(spark, sf_dir, "pages"))
    out = None
    for p in TREES[tree]:
        rows = p.rows(spark, sf_dir)
        made = shred(spread(rows) if len(TREES[tree]) == 1 else rows, p.entity, list(p.leaves))
        out = made if out is None else out.unionByName(made)
    return out


def nodes(leaf_rows: DataFrame) -> DataFrame:
    """All nodes, inner ones too: entity, dewey, level, tag, parent, path, value (null for inner nodes)."""
    up = F.transform(F.sequence(F.lit(1), F.size("dewey")), lambda n: F.struct(F.slice("dewey", 1, n).alias("dewey"), F.array_join(F.slice(F.split("path", "/"), 1, n), "/").alias("path"), F.when(n == F.size("dewey"), F.col("value")).alias("value")))
    every = leaf_rows.select(F.explode(up).alias("x")).select("x.*").groupBy("dewey", "path").agg(F.max("value").alias("value"))
    return every.select(
        F.get("dewey", F.lit(1)).alias("entity"), "dewey", (F.size("dewey") - 1).alias("level"), F.element_at(F.split("path", "/"), -1).alias("tag"), F.slice("dewey", 1, F.size("dewey") - 1).alias("parent"), "path", "value"
    )


def node_places(leaf_rows: DataFrame) -> DataFrame:
    """All nodes without their values, which cost a sort: entity, dewey, level, tag, parent, path."""
    up = F.transform(F.sequence(F.lit(1), F.size("dewey")), lambda n: F.struct(F.slice("dewey", 1, n).alias("dewey"), F.array_join(F.slice(F.split("path", "/"), 1, n), "/").alias("path")))
    every = leaf_rows.select("dewey", "path").select(F.explode(up).alias("x")).select("x.*").distinct()
    return every.select(F.get("dewey", F.lit(1)).alias("entity"), "dewey", (F.size("dewey") - 1).alias("level"), F.element_at(F.split("path", "/"), -1).alias("tag"), F.slice("dewey", 1, F.size("dewey") - 1).alias("parent"), "path")


def leaves_sql(tree: str) -> str:
    """The same leaves for the oracle: entity, dewey (comma-joined), path, value."""
    out = []
    for p in TREES[tree]:
        for k, (path, where, value) in enumerate(p.leaves):
            v = p.sql_values[k] if p.sql_values else value
            out.append(f"SELECT CAST({p.entity} AS BIGINT) AS entity, concat_ws(',', 0, {p.entity}, {where}) AS dewey, 'db/{path}' AS path, CAST({v} AS VARCHAR) AS value FROM {p.sql}")
    return "(SELECT * FROM (" + " UNION ALL ".join(out) + ") WHERE length(trim(value)) > 0)"
