"""Nearest neighbours by curve: walk to the first site either way, then look into the ball that it bounds."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from curvewright.functions.columns import encode
from curvewright.functions.curves import CurveSpec
from curvewright.operators.layout import global_rank, paged
from curvewright.operators.sizes import ranges_for
from curvewright.plans.ranges import decompose_box, interval_join
from curvewright.session import materialize


def _distance(a: list, b: list, metric: str = "l1"):
    column = lambda c: F.col(c) if isinstance(c, str) else c
    gaps = [F.abs(column(x) - column(y)) for x, y in zip(a, b)]
    if metric == "linf":
        return F.greatest(*gaps)
    if metric == "l2sq":
        return sum((g * g for g in gaps[1:]), gaps[0] * gaps[0])
    return sum(gaps[1:], gaps[0])


def _walk(queries: DataFrame, sites: DataFrame, spec: CurveSpec) -> DataFrame:
    """Each query with the site before it and the site after it on the curve.

    Queries and sites together are ranged by (value, id) into stretches of about equal size, so a crowded cell is shared by
    several. Within a stretch a window finds both sites; those of the stretches before and after are carried in as one row a stretch.
    """
    q = encode(queries.select("id", "c0", "c1"), ["c0", "c1"], spec, "v").select("v", "id", "c0", "c1", F.lit(None).cast("struct<v:bigint,neg:bigint,id:bigint,c0:int,c1:int>").alias("site"))
    s = encode(sites.select("id", "c0", "c1"), ["c0", "c1"], spec, "v")
    s = s.select("v", F.lit(None).cast("bigint").alias("id"), "c0", "c1", F.struct("v", (-F.col("id")).alias("neg"), "id", "c0", "c1").alias("site"))
    both = q.unionByName(s)
    both = both.repartitionByRange(ranges_for(both), "v", F.coalesce("id", "site.id"))
    both = materialize(both.withColumn("block", F.spark_partition_id()), "walked")
    ahead = F.when(F.col("site").isNotNull(), F.struct("site.v", "site.id", "site.c0", "site.c1"))
    ends = both.groupBy("block").agg(F.max("site").alias("last"), F.min(ahead).alias("first"))
    w = Window.orderBy("block")  # one row for each stretch
    carried = ends.select("block", F.max("last").over(w.rowsBetween(Window.unboundedPreceding, -1)).alias("before_"), F.min("first").over(w.rowsBetween(1, Window.unboundedFollowing)).alias("after_"))
    local = Window.partitionBy("block").orderBy("v")
    found = both.select(
        "block", "v", "id", "c0", "c1", "site",
        F.max("site").over(local.rangeBetween(Window.unboundedPreceding, 0)).alias("before"),
        F.min(ahead).over(local.rangeBetween(0, Window.unboundedFollowing)).alias("after"),
    ).where("site IS NULL")
    # sites of one value may lie in several stretches: the extremes of both, not the own stretch's alone
    return found.join(carried, "block").select("id", "v", "c0", "c1", F.greatest("before", "before_").alias("before"), F.least("after", "after_").alias("after"))


def nearest_on_curve(queries: DataFrame, sites: DataFrame, spec: CurveSpec, bound: str = "first", metric: str = "l1") -> DataFrame:
    """The first site met walking both ways: ``id``, cell, ``site_id`` and ``dist``; an upper bound of the nearest one's.

    Equally far on the curve: the nearer in space, then the smaller id. ``bound="both"`` takes the nearer of the two.
    """
    walked = _walk(queries, sites, spec)
    option = lambda name: F.when(F.col(name).isNotNull(), F.struct(
        (F.abs(F.col(f"{name}.v") - F.col("v")) if bound == "first" else F.lit(0).cast("long")).alias("gap"),
        _distance(["c0", "c1"], [f"{name}.c0", f"{name}.c1"], metric).cast("long").alias("dist"), F.col(f"{name}.id").alias("site_id")))
    best = F.least(option("before"), option("after"))
    return walked.withColumn("best", best).select("id", "c0", "c1", F.col("best.site_id").alias("site_id"), F.col("best.dist").alias("dist"))


def _ball(bounded: DataFrame, sites: DataFrame, spec: CurveSpec, metric: str = "l1") -> DataFrame:
    """Pairs of a query and a site within its ``dist``: bins as wide as the bound, at the level that fits it."""
    radius = F.ceil(F.sqrt("dist")) if metric == "l2sq" else F.col("dist")
    level = F.ceil(F.log2(F.greatest(radius, F.lit(1)))).cast("int")
    around = F.sequence(F.lit(-1), F.lit(1))
    q = bounded.where("dist IS NOT NULL").withColumn("level", level)
    q = q.withColumn("i", F.explode(around)).withColumn("j", F.explode(around))
    q = q.withColumns({"b0": F.expr("shiftright(c0, level) + i"), "b1": F.expr("shiftright(c1, level) + j")})
    s = sites.select(F.col("id").alias("sid"), F.col("c0").alias("s0"), F.col("c1").alias("s1")).withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(spec.n + 1))))
    s = s.withColumns({"b0": F.expr("shiftright(s0, level)"), "b1": F.expr("shiftright(s1, level)")})
    return q.join(s, ["level", "b0", "b1"]).withColumn("d", _distance(["c0", "c1"], ["s0", "s1"], metric).cast("long")).where(F.col("d") <= F.col("dist"))


def nearest(queries: DataFrame, sites: DataFrame, spec: CurveSpec, bound: str = "first", explain: bool = False, metric: str = "l1") -> DataFrame:
    """Each query's nearest site (ties: smaller id) by ``metric``: l1 (Manhattan), linf, or l2sq (squares of Euclidean distances).

    Null where there are no sites. With ``explain``: also the bound, and how many sites the ball had.
    """
    bounded = nearest_on_curve(queries, sites, spec, bound, metric)
    met = _ball(bounded.select("id", "c0", "c1", "dist"), sites, spec, metric)
    best = met.groupBy("id").agg(F.min(F.struct("d", "sid")).alias("m"), F.count("*").alias("examined"))
    out = bounded.select("id", F.col("dist").alias("bound")).join(best, "id", "left")
    out = out.select("id", F.col("m.sid").alias("site_id"), F.col("m.d").alias("dist"), "bound", "examined")
    return out if explain else out.select("id", "site_id", "dist")


def nn_pages(queries: DataFrame, sites: DataFrame, spec: CurveSpec, capacity: int, bound: str = "first") -> DataFrame:
    """What the last step of a search reads: for each query the ``intervals`` of the square around its bound on the curve, the
    ``pages`` of stored sites in them, the ``points`` of the square, and how many of them are within the bound (``examined``)."""
    squares = nearest_on_curve(queries, sites, spec, bound).select("id", "c0", "c1", "dist").where("dist IS NOT NULL")

    @F.pandas_udf("array<struct<lo:bigint,hi:bigint>>")
    def intervals(c0: pd.Series, c1: pd.Series, dist: pd.Series) -> pd.Series:
        boxes = (decompose_box(spec, (x - d, y - d), (x + d, y + d)) for x, y, d in zip(c0, c1, dist))
        return pd.Series([[{"lo": a, "hi": b} for a, b in box] for box in boxes])

    cut = squares.withColumn("some", intervals("c0", "c1", "dist"))
    stored = paged(encode(sites, ["c0", "c1"], spec, "v"), "v", ["id"], capacity).select(F.col("id").alias("sid"), F.col("c0").alias("s0"), F.col("c1").alias("s1"), "v", "page_id")
    found = interval_join(stored, cut.select("id", "c0", "c1", "dist", F.inline("some")), "v", max(0, spec.n * spec.k - 8))
    near = _distance(["c0", "c1"], ["s0", "s1"]) <= F.col("dist")
    read = found.groupBy("id").agg(F.count_distinct("page_id").alias("pages"), F.count("*").alias("points"), F.count_if(near).alias("examined"))
    return cut.select("id", F.size("some").cast("long").alias("intervals")).join(read, "id")


def nearest_brute(queries: DataFrame, sites: DataFrame, metric: str = "l1", max_sites: int = 100_000) -> DataFrame:
    """The exact baseline: every query cell against every site cell; the sites must be few enough to broadcast.

    Queries of one cell have one answer, and of the sites of one cell only the smallest id can be it, so repeated cells are
    compared once. A cell's distances are reduced on its own row: pairs are never rows, and nothing but cells is exchanged.
    """
    if sites.limit(max_sites + 1).count() > max_sites:
        raise ValueError(f"over {max_sites} sites; use nearest()")
    homes = sites.groupBy(F.col("c0").alias("s0"), F.col("c1").alias("s1")).agg(F.min("id").alias("sid"))
    held = homes.agg(F.collect_list(F.struct("s0", "s1", "sid")).alias("homes")).where(F.size("homes") > 0)
    asked = queries.select(F.col("c0").alias("a0"), F.col("c1").alias("a1")).repartition(ranges_for(queries), "a0", "a1").distinct()
    option = lambda h: F.struct(_distance(["a0", "a1"], [h.s0, h.s1], metric).cast("long").alias("d"), h.sid.alias("sid"))
    near = asked.crossJoin(F.broadcast(held)).select("a0", "a1", F.array_min(F.transform("homes", option)).alias("m"))
    met = queries.join(near, F.col("c0").eqNullSafe(F.col("a0")) & F.col("c1").eqNullSafe(F.col("a1")))
    return met.groupBy("id").agg(F.min("m").alias("m")).select("id", F.col("m.sid").alias("site_id"), F.col("m.d").alias("dist"))


def k_nearest(queries: DataFrame, sites: DataFrame, spec: CurveSpec, m: int, metric: str = "l1") -> DataFrame:
    """The ``m`` nearest sites: the ``m`` curve neighbours each way bound the ball."""
    ranked = global_rank(encode(sites, ["c0", "c1"], spec, "sv"), ["sv", "id"], name="rank").select("rank", F.col("id").alias("sid"), F.col("c0").alias("s0"), F.col("c1").alias("s1"))
    walked = _walk(queries, sites, spec).select("id", "c0", "c1", F.coalesce("before.id", "after.id").alias("near"))
    placed = walked.join(ranked.select(F.col("sid").alias("near"), F.col("rank").alias("at")), "near").withColumn("rank", F.explode(F.sequence(F.col("at") - m, F.col("at") + m)))
    some = placed.join(ranked, "rank").withColumn("d", _distance(["c0", "c1"], ["s0", "s1"], metric).cast("long"))
    bound = some.groupBy("id", "c0", "c1").agg(F.sort_array(F.collect_list("d")).alias("ds")).select("id", "c0", "c1", F.element_at("ds", F.least(F.lit(m), F.size("ds"))).alias("dist"))
    w = Window.partitionBy("id").orderBy("d", "sid")
    return _ball(bound, sites, spec, metric).withColumn("place", F.row_number().over(w)).where(F.col("place") <= m).select("id", "place", F.col("sid").alias("site_id"), F.col("d").alias("dist"))


def nn_quality(queries: DataFrame, sites: DataFrame, spec: CurveSpec) -> DataFrame:
    """How far the first site met is beyond the nearest: sums over queries, and how often it is the nearest."""
    both = nearest(queries, sites, spec, explain=True)
    return both.agg(F.count("*").alias("queries"), F.sum("bound").alias("met_dist"), F.sum("dist").alias("true_dist"), F.count_if(F.col("bound") == F.col("dist")).alias("hits"), F.sum("examined").alias("examined"))


def curve_tour(points: DataFrame, spec: CurveSpec) -> DataFrame:
    """Points in curve order with the length of the leg that leads to each: ``rank``, ``id``, ``leg``."""
    ranked = global_rank(encode(points, ["c0", "c1"], spec, "v"), ["v", "id"]).select("rank", "id", "c0", "c1")
    prior = ranked.select((F.col("rank") + 1).alias("rank"), F.col("c0").alias("p0"), F.col("c1").alias("p1"))
    return ranked.join(prior, "rank", "left").select("rank", "id", _distance(["c0", "c1"], ["p0", "p1"]).cast("long").alias("leg"))
