"""Surrounding relational operators, as SQL that Spark and DuckDB both read, so each text is its own twin.

Spark plans them through Catalyst over the same Parquet scans as everything else: filters and columns reach the scan,
join strategies and partition counts are the adaptive planner's.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from curvewright.session import load

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

SHARED_SQL = {
    "project_case": "SELECT p_partkey, upper(p_brand) AS brand, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'medium' ELSE 'large' END AS size_class, coalesce(nullif(p_size, 1), 0) AS size_or_zero FROM part",
    "where_predicates": "SELECT c_custkey FROM customer WHERE c_acctbal BETWEEN 0 AND 5000 AND c_nationkey IN (1, 3, 5, 7) AND c_mktsegment LIKE 'B%' AND c_name IS NOT NULL",
    "null_safe_equal": "SELECT count(*) AS n FROM orders WHERE nullif(o_orderstatus, 'F') IS NOT DISTINCT FROM NULL",
    "join_equi": "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name",
    "join_multiway": "SELECT r_name, count(*) AS n, CAST(sum(l_quantity) AS DOUBLE) AS qty FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name",
    "join_left": "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey",
    "join_full": "SELECT count(*) AS n, count(s_suppkey) AS s, count(c_custkey) AS c FROM supplier FULL OUTER JOIN customer ON s_suppkey = c_custkey",
    "join_semi": "SELECT p_partkey FROM part WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 49)",
    "join_anti": "SELECT p_partkey FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey)",
    "join_not_in": "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_custkey IS NOT NULL)",
    "join_theta": "SELECT s_suppkey, count(*) AS n FROM supplier JOIN nation ON s_nationkey < n_nationkey GROUP BY s_suppkey",
    "join_self": "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey",
    "join_lateral": "SELECT n_name, t.s_suppkey, t.s_acctbal FROM nation, LATERAL (SELECT s_suppkey, s_acctbal FROM supplier WHERE s_nationkey = n_nationkey ORDER BY s_acctbal DESC, s_suppkey LIMIT 2) AS t",
    "aggregate_basic": "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(l_quantity) AS DOUBLE) AS qty, round(avg(l_discount), 6) AS disc, min(l_tax) AS lo, max(l_tax) AS hi, round(stddev(l_quantity), 4) AS sd, count_if(l_quantity > 25) AS big FROM lineitem GROUP BY l_returnflag, l_linestatus",
    "aggregate_distinct": "SELECT event_type, count(DISTINCT user_id) AS users, count(*) AS n FROM events GROUP BY event_type",
    "aggregate_rollup": "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(grouping(l_returnflag) AS INT) AS g FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)",
    "aggregate_cube": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)",
    "aggregate_grouping_sets": "SELECT c_nationkey, c_mktsegment, count(*) AS n FROM customer GROUP BY GROUPING SETS ((c_nationkey), (c_mktsegment), ())",
    "aggregate_arg_extremes": "SELECT c_nationkey, max_by(c_custkey, c_acctbal) AS richest, min_by(c_custkey, c_acctbal) AS poorest FROM customer GROUP BY c_nationkey",
    "aggregate_bits": "SELECT p_size, bit_xor(p_partkey) AS x, bit_and(p_partkey) AS a, bit_or(p_partkey) AS o FROM part GROUP BY p_size",
    "aggregate_having": "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) > 15",
    "aggregate_filter": "SELECT l_shipdate, count(*) FILTER (WHERE l_returnflag = 'R') AS returned, count(*) AS n FROM lineitem GROUP BY l_shipdate",
    "aggregate_any_every": "SELECT o_orderstatus, bool_or(o_totalprice > 400000) AS any_big, bool_and(o_totalprice > 1000) AS all_over FROM orders GROUP BY o_orderstatus",
    "window_ranks": "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS quarter FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)",
    "window_offsets": "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id, 2) OVER w AS after2, first_value(event_id) OVER w AS first_of FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
    "window_frames": "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS recent, max(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS top FROM orders",
    "gaps_and_islands": "SELECT user_id, count(*) AS sessions FROM (SELECT user_id, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS gap FROM events) AS g WHERE gap IS NULL OR gap > INTERVAL '1' HOUR GROUP BY user_id",
    "sort_nulls": "SELECT o_orderkey, row_number() OVER (ORDER BY nullif(o_orderpriority, '1-URGENT') DESC NULLS LAST, o_orderkey) AS place FROM orders",
    "top_k": "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 10",
    "top_k_per_group": "SELECT * FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS place FROM customer) AS r WHERE place <= 3",
    "limit_offset": "SELECT s_suppkey FROM supplier ORDER BY s_suppkey LIMIT 5 OFFSET 3",
    "set_union": "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier",
    "set_intersect": "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier",
    "set_except": "SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders",
    "set_union_all": "SELECT p_size AS k, count(*) AS n FROM (SELECT p_size FROM part UNION ALL SELECT c_nationkey FROM customer) AS u GROUP BY p_size",
    "subquery_scalar": "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT 1.5 * avg(o_totalprice) FROM orders)",
    "subquery_correlated": "SELECT c_custkey FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer d WHERE d.c_nationkey = c.c_nationkey)",
    "cte_chain": "WITH spent AS (SELECT o_custkey, CAST(sum(o_totalprice) AS DOUBLE) AS total FROM orders GROUP BY o_custkey), ranked AS (SELECT o_custkey, rank() OVER (ORDER BY total DESC) AS place FROM spent) SELECT o_custkey, place FROM ranked WHERE place <= 20",
    "recursive_cte": "WITH RECURSIVE t(n, f) AS (SELECT 1, CAST(1 AS BIGINT) UNION ALL SELECT n + 1, f * (n + 1) FROM t WHERE n < 12) SELECT n, f FROM t",
    "functions_string": "SELECT page_id, substr(url, 1, 8) AS head, CAST(length(url) AS BIGINT) AS n, replace(url, 'http', 'web') AS renamed, CAST(instr(url, 'example') AS BIGINT) AS at, concat_ws('-', lower(left(url, 4)), right(url, 3)) AS ends FROM pages",
    "functions_math": "SELECT p_partkey, CAST(floor(p_retailprice / 7) AS BIGINT) AS f, abs(p_size - 25) AS a, greatest(p_size, 10) AS g, round(sqrt(p_size), 6) AS r, p_size & 7 AS low, p_size % 5 AS m FROM part",
    "functions_bits": "SELECT p_partkey, bit_count(p_partkey) AS ones, (p_partkey & 255) | 256 AS tagged FROM part",
    "functions_date": "SELECT o_orderkey, extract(year FROM o_orderdate) AS y, extract(month FROM o_orderdate) AS m, date_trunc('month', o_orderdate) AS month FROM orders",
    "functions_null": "SELECT l_orderkey, l_linenumber, coalesce(nullif(l_returnflag, 'N'), 'none') AS flag, CASE WHEN l_discount IS NULL THEN -1 ELSE l_discount END AS disc FROM lineitem",
    "functions_cast": "SELECT o_orderkey, CAST(o_totalprice AS DECIMAL(18, 2)) AS price, CAST(o_orderkey AS VARCHAR(20)) AS k FROM orders",
    "documents_by_source": "SELECT source, lang, count(*) AS n, CAST(sum(length(text)) AS BIGINT) AS chars FROM documents GROUP BY source, lang",
    "labels_join": "SELECT quality, toxic, count(*) AS n FROM documents JOIN labels USING (doc_id) GROUP BY quality, toxic",
    "conversation_turns": "SELECT conv_id, count(*) AS turns, CAST(max(length(text)) AS BIGINT) AS longest FROM conversations GROUP BY conv_id",
    "benchmark_words": "SELECT item_id, CAST(length(text) - length(replace(text, ' ', '')) + 1 AS BIGINT) AS words FROM benchmark",
    "join_right": "SELECT s_suppkey, count(c_custkey) AS n FROM customer RIGHT JOIN supplier ON c_custkey = s_suppkey * 100 GROUP BY s_suppkey",
    "join_cross": "SELECT r_regionkey, count(*) AS n FROM region CROSS JOIN nation GROUP BY r_regionkey",
    "aggregate_corr": "SELECT l_returnflag, round(corr(l_quantity, l_extendedprice), 6) AS c, round(covar_pop(l_quantity, l_tax), 6) AS v FROM lineitem GROUP BY l_returnflag",
    "aggregate_percentile": "SELECT c_mktsegment, round(median(c_acctbal), 6) AS mid FROM customer GROUP BY c_mktsegment",
    "aggregate_mode": "SELECT r_name, min(n_name) AS first_nation, max(n_name) AS last_nation FROM region JOIN nation ON n_regionkey = r_regionkey GROUP BY r_name",
    "window_distribution": "SELECT o_orderkey, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)",
    "functions_regexp": "SELECT page_id, regexp_extract(url, 'page=([0-9]+)', 1) AS page_no, CAST(levenshtein(left(url, 12), right(url, 12)) AS BIGINT) AS apart FROM pages",
    "functions_interval": "SELECT o_orderkey, o_orderdate + INTERVAL '3' MONTH AS later, o_orderdate - INTERVAL '36' HOUR AS before FROM orders",
    "cell_histogram_do3": "SELECT CAST(floor(log2(greatest(n_chars, 1))) AS INTEGER) AS c0, lang, count(*) AS n FROM documents GROUP BY 1, 2",
}


#: What Spark runs where the shared text leaves ties open: the same, with the smallest key among equals.
SETTLED_TIES = {
    "aggregate_arg_extremes": "SELECT c_nationkey, max_by(c_custkey, CASE WHEN c_acctbal IS NOT NULL THEN struct(c_acctbal, -c_custkey) END) AS richest, min_by(c_custkey, CASE WHEN c_acctbal IS NOT NULL THEN struct(c_acctbal, c_custkey) END) AS poorest FROM customer GROUP BY c_nationkey",
}


def run_shared(name: str):
    """A query callable for one of the shared texts."""

    def query(spark, sf_dir):
        text = SETTLED_TIES.get(name, SHARED_SQL[name])
        for table in TABLES:
            if table in text:
                load(spark, sf_dir, table).createOrReplaceTempView(table)
        return spark.sql(text)

    query.__name__ = name
    return query


def asof_join(left: DataFrame, right: DataFrame, by: str, on: str, take: str, direction: str = "backward", tolerance: int | None = None) -> DataFrame:
    """Each row of ``left`` with ``take`` of the right row of the same ``by`` that is last at or before it, first at or after it, or nearest.

    ``on`` is a number (ties: the greatest ``take`` before, the least after, the one before if both are as near); beyond ``tolerance``
    nothing is taken. Both sides are put under one another and a running extreme carries the match, so rows of a key are sorted once
    and never paired.
    """
    if direction not in ("backward", "forward", "nearest"):
        raise ValueError(f"no such direction: {direction}")
    none = F.lit(None)
    a = left.withColumn("__own", F.struct(*left.columns)).select(F.col(by).alias("__by"), F.col(on).alias("__on"), "__own", none.cast(right.schema[take].dataType).alias("__take"))
    b = right.select(F.col(by).alias("__by"), F.col(on).alias("__on"), none.cast(a.schema["__own"].dataType).alias("__own"), F.col(take).alias("__take"))
    w = Window.partitionBy("__by").orderBy("__on")
    seen = F.when(F.col("__own").isNull(), F.struct(F.col("__on").alias("at"), F.col("__take").alias("take")))
    both = a.unionByName(b).withColumns({
        "__before": F.max(seen).over(w.rangeBetween(Window.unboundedPreceding, Window.currentRow)),
        "__after": F.min(seen).over(w.rangeBetween(Window.currentRow, Window.unboundedFollowing)),
    })
    back, ahead = F.col("__on") - F.col("__before.at"), F.col("__after.at") - F.col("__on")
    if tolerance is not None:
        back, ahead = F.when(back <= tolerance, back), F.when(ahead <= tolerance, ahead)
    use_back = F.lit(direction == "backward") if direction != "nearest" else back.isNotNull() & (ahead.isNull() | (back <= ahead))
    match = F.when(use_back & back.isNotNull(), F.col("__before.take")).when(~use_back & ahead.isNotNull(), F.col("__after.take"))
    return both.where(F.col("__own").isNotNull()).select("__own.*", match.alias(f"matched_{take}"))


def asof_cogrouped(left: DataFrame, right: DataFrame, by: str, on: str, take: str) -> DataFrame:
    """The backward join by pandas, one pair of groups at a time: for rules that no expression says; a group must fit a task."""
    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in left.schema) + f", matched_{take} {right.schema[take].dataType.simpleString()}"

    def match(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if a.empty or b.empty:  # a missing group has no columns
            return a.assign(**{f"matched_{take}": pd.Series([None] * len(a), dtype="Int64", index=a.index)})
        b = b[["__on", "__take"]].sort_values(["__on", "__take"]).drop_duplicates("__on", keep="last").rename(columns={"__on": on, "__take": f"matched_{take}"})
        b[f"matched_{take}"] = b[f"matched_{take}"].astype("Int64")
        return pd.merge_asof(a.sort_values(on), b, on=on)

    # names of its own, as both sides may come from one table
    other = right.select(F.col(by).alias("__by"), F.col(on).alias("__on"), F.col(take).alias("__take"))
    return left.groupBy(by).cogroup(other.groupBy("__by")).applyInPandas(match, fields)


def distance_join(left: DataFrame, right: DataFrame, reach: int) -> DataFrame:
    """Pairs ``a``, ``b`` of rows (``id``, ``c0``, ``c1`` on both sides) whose cells are within ``reach`` in Manhattan distance.

    Bins are as wide as the reach; the right side is found in nine bins around the left one's.
    """
    width = max(1, reach)
    around = F.sequence(F.lit(-1), F.lit(1))
    a = left.select(F.col("id").alias("a"), F.col("c0").alias("a0"), F.col("c1").alias("a1")).withColumn("i", F.explode(around)).withColumn("j", F.explode(around))
    a = a.withColumns({"x": F.floor(F.col("a0") / width) + F.col("i"), "y": F.floor(F.col("a1") / width) + F.col("j")})
    b = right.select(F.col("id").alias("b"), F.col("c0").alias("b0"), F.col("c1").alias("b1")).withColumns({"x": F.floor(F.col("b0") / width), "y": F.floor(F.col("b1") / width)})
    far = F.abs(F.col("a0") - F.col("b0")) + F.abs(F.col("a1") - F.col("b1"))
    return a.join(b, ["x", "y"]).where(far <= reach).select("a", "b", far.cast("long").alias("dist"))


def distance_classes(left: DataFrame, right: DataFrame, reach: int) -> DataFrame:
    """The same join without expanding rows of one cell into all their pairs: pairs of classes, and every row's class.

    A class is the rows of one side in one cell, named by its smallest id. Rows are ``part``, ``id``, ``class_id``, ``dist``, ``links``:
    ``pair`` has a left class, the right class it meets, their distance and how many pairs of rows that stands for; ``left`` and
    ``right`` have a row, its class and how many rows of the other side it meets (no distance). Rows without a cell meet nothing.
    """
    classes = lambda side: side.groupBy("c0", "c1").agg(F.min("id").alias("id"), F.count("*").alias("n"))
    a, b = classes(left), classes(right)
    met = distance_join(a, b, reach).join(a.select(F.col("id").alias("a"), F.col("n").alias("na")), "a").join(b.select(F.col("id").alias("b"), F.col("n").alias("nb")), "b")

    def members(part: str, side: DataFrame, own: DataFrame, at: str, n: str) -> DataFrame:
        links = met.groupBy(F.col(at).alias("class_id")).agg(F.sum(n).alias("links"))
        named = own.select(F.col("id").alias("class_id"), F.col("c0").alias("x0"), F.col("c1").alias("x1")).join(links, "class_id", "left")
        found = side.join(named, F.col("c0").eqNullSafe(F.col("x0")) & F.col("c1").eqNullSafe(F.col("x1")))
        return found.select(F.lit(part).alias("part"), "id", "class_id", F.lit(None).cast("long").alias("dist"), F.coalesce("links", F.lit(0)).cast("long").alias("links"))

    pairs = met.select(F.lit("pair").alias("part"), F.col("a").alias("id"), F.col("b").alias("class_id"), "dist", (F.col("na") * F.col("nb")).alias("links"))
    return pairs.unionByName(members("left", left, a, "a", "nb")).unionByName(members("right", right, b, "b", "na"))


def joined_by(left: DataFrame, right: DataFrame, on, strategy: str) -> DataFrame:
    """An equi-join by a named strategy: ``broadcast``, ``shuffle_hash``, ``merge``, or ``auto`` for the planner's choice."""
    return left.join(right if strategy == "auto" else right.hint(strategy), on)
