"""The engine on complete grids and on the smallest tables, against exact totals and plain versions."""

import time
from itertools import product

import pytest

import __spark_entry__ as entry
from curvewright import registry
from curvewright.functions.columns import arrow_value, decode, encode, register_sql, value_column, wide_value
from curvewright.functions.curves import CurveSpec, all_boxes, encode_arrays
from curvewright.operators import layout, measures, nearest, relational
from curvewright.plans import ranges
from curvewright.streaming import curvestream

SF = "/root/testdata/sf0.001"
# Cluster totals over all boxes and distance sums for two axes, one to four bits.
CLUSTERS = {"h": (10, 164, 3792, 103488), "r": (10, 192, 5216, 161024), "z": (11, 216, 5712, 171776)}
DISTANCES = {"h": (4, 32, 210, 1252), "r": (4, 44, 320, 2180), "z": (6, 44, 310, 2024)}


@pytest.mark.parametrize("kind", "hrz")
def test_published_totals(spark, kind):
    for n in (1, 2, 3, 4):
        spec = CurveSpec(kind, n, 2)
        assert measures.avg_clusters(spark, spec).first().total == CLUSTERS[kind][n - 1]
        assert measures.avg_max_neighbor_distance(spark, spec).first().total == DISTANCES[kind][n - 1]


def test_methods_agree(spark):
    spec = CurveSpec("h", 2, 2)
    totals = {m: measures.avg_clusters(spark, spec, method=m).first().total for m in ("weights", "enumerate", "border")}
    assert set(totals.values()) == {164}
    with pytest.raises(ValueError):
        measures.avg_clusters(spark, CurveSpec("z", 2, 2), method="border")
    assert sum(measures.clusters_in_box(spec, lo, hi) for lo, hi in all_boxes(spec)) == 164


def test_hilbert_wins(spark):
    for k, n, side in ((2, 3, None), (3, 2, None), (4, 2, 3)):
        average = {kind: measures.avg_clusters(spark, CurveSpec(kind, n, k), side).first().average for kind in "hrz"}
        assert average["h"] < average["r"] <= average["z"]
    reach = {kind: measures.avg_max_neighbor_distance(spark, CurveSpec(kind, 3, 2)).first().average for kind in "hrz"}
    assert reach["h"] < reach["z"] < reach["r"]


@pytest.mark.parametrize("kind,k,n", [(kind, k, n) for kind in ("z", "r", "h", "rowmajor") for k, n in ((2, 3), (3, 2))])
def test_boxes_are_their_clusters(kind, k, n):
    spec = CurveSpec(kind, n, k)
    for lo, hi in list(all_boxes(spec))[::37]:
        inside = sorted(encode_arrays(list(zip(*product(*(range(a, b + 1) for a, b in zip(lo, hi))))), spec).tolist())
        want = []
        for v in inside:
            if want and want[-1][1] + 1 == v:
                want[-1][1] = v
            else:
                want.append([v, v])
        assert ranges.decompose_box(spec, lo, hi) == [tuple(w) for w in want]
        capped = ranges.decompose_box(spec, lo, hi, 2)
        assert len(capped) <= 2 and all(any(a <= v <= b for a, b in capped) for v in inside)
    assert ranges.decompose_box(spec, (5,) * k, (2,) * k) == []


def test_forms_of_the_value_agree(spark):
    spec = CurveSpec("h", 4, 3)
    grid = spark.range(4096).selectExpr("cast(id % 16 as int) a", "cast(id div 16 % 16 as int) b", "cast(id div 256 as int) c")
    grid = grid.unionByName(spark.createDataFrame([(1, None, 2)], "a int, b int, c int"))
    both = decode(encode(grid, ["a", "b", "c"], spec, "v"), "v", spec, ["x", "y", "z"])
    both = both.withColumns({"f": value_column(["a", "b", "c"], spec), "p": arrow_value(spec)("a", "b", "c"), "w": wide_value(spec)("a", "b", "c")})
    # collected, as a filter on the computed value would repeat its expression at every level
    rows = both.collect()
    assert all((r.a, r.b, r.c) == (r.x, r.y, r.z) and r.v == r.f == r.p == int.from_bytes(r.w, "big") for r in rows if r.b is not None)
    assert [(r.v, r.p, r.w) for r in rows if r.b is None] == [(None, None, None)]
    register_sql(spark)
    assert spark.sql("SELECT sfc_z(1, 6) z, sfc_h(1, 2) h").first().z == 22


def test_box_reaches_the_scan(spark):
    df = spark.range(64).selectExpr("id v", "cast(id % 8 as int) c0", "cast(id div 8 as int) c1")
    stored = layout.clustered(df.select(*df.columns), "v", 2)
    plan = ranges.range_query(stored, CurveSpec("z", 3, 2), ["c0", "c1"], (0, 0), (3, 3))._jdf.queryExecution().toString()
    assert "PushedFilters: [" in plan and "GreaterThanOrEqual(v" in plan


def test_nearest_with_few_or_no_sites(spark):
    spec = CurveSpec("z", 4, 2)
    q = spark.createDataFrame([(1, 0, 0), (2, 15, 15), (3, 7, 7)], "id bigint, c0 int, c1 int")
    s = spark.createDataFrame([(9, 7, 7), (8, 7, 7)], "id bigint, c0 int, c1 int")
    assert sorted(tuple(r) for r in nearest.nearest(q, s, spec).collect()) == [(1, 8, 14), (2, 8, 16), (3, 8, 0)]
    assert {(r.site_id, r.dist) for r in nearest.nearest(q, s.limit(0), spec).collect()} == {(None, None)}
    with pytest.raises(ValueError):
        nearest.nearest_brute(q, s, max_sites=1)


def _sites_and_queries(spark):
    """Crowded cells, ties between cells, and coordinates that are null."""
    q = spark.range(600).selectExpr("id", "cast(if(id % 50 = 0, null, id % 7 * 3) as int) c0", "cast(id % 11 * 2 as int) c1")
    s = spark.range(90).selectExpr("1000 - id id", "cast(id % 5 * 5 as int) c0", "cast(id % 4 * 6 as int) c1")
    return q.where("c0 IS NOT NULL"), s, q.where("c0 IS NULL")


def _brute_rows(q, s, far):
    sites = [tuple(r) for r in s.collect()]
    return sorted((i, *min((far(abs(x - a), abs(y - b)), n) for n, a, b in sites)[::-1]) for i, x, y in q.collect())


def _no_pair_rows(spark, found):
    """The plan has no join of rows with rows by nested loops but with the one row that holds all sites."""
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    return "collect_list" in plan and plan.count("Join Cross") + plan.count("Join Inner\n") <= 1


def test_brute_compares_cells_l1(spark):
    q, s, odd = _sites_and_queries(spark)
    found = nearest.nearest_brute(q, s)
    assert sorted(tuple(r) for r in found.collect()) == _brute_rows(q, s, lambda x, y: x + y)
    assert _no_pair_rows(spark, found)
    assert nearest.nearest_brute(q, s.limit(0)).count() == 0
    assert {(r.site_id, r.dist) for r in nearest.nearest_brute(odd, s).collect()} == {(911, None)}


def test_brute_compares_cells_l2sq(spark):
    q, s, _ = _sites_and_queries(spark)
    found = nearest.nearest_brute(q, s, "l2sq")
    assert sorted(tuple(r) for r in found.collect()) == _brute_rows(q, s, lambda x, y: x * x + y * y)
    assert _no_pair_rows(spark, found)


def test_brute_compares_cells_linf(spark):
    q, s, _ = _sites_and_queries(spark)
    found = nearest.nearest_brute(q, s, "linf")
    assert sorted(tuple(r) for r in found.collect()) == _brute_rows(q, s, lambda x, y: max(x, y))
    assert _no_pair_rows(spark, found)


def test_distance_classes_lose_no_pair(spark):
    q, s, odd = _sites_and_queries(spark)
    far = q.limit(1).selectExpr("cast(5000 as bigint) id", "900 c0", "900 c1")
    everyone = q.unionByName(odd).unionByName(far)
    want = sorted(tuple(r) for r in relational.distance_join(everyone, s, 3).collect())
    assert len(want) > 1000
    rows = relational.distance_classes(everyone, s, 3).collect()
    of = {part: {r.id: r for r in rows if r.part == part} for part in ("left", "right")}
    pairs = {(r.id, r.class_id): r for r in rows if r.part == "pair"}
    assert len(rows) == everyone.count() + s.count() + len(pairs) and len(pairs) < len(want) // 10
    assert sorted((a.id, b.id, pairs[a.class_id, b.class_id].dist) for a in of["left"].values() for b in of["right"].values() if (a.class_id, b.class_id) in pairs) == want
    for part, at in (("left", 0), ("right", 1)):
        assert all(r.links == sum(w[at] == r.id for w in want) for r in of[part].values())
    assert sum(r.links for r in pairs.values()) == len(want) and of["left"][5000].links == 0


def test_distance_query_and_its_sql(spark):
    duckdb = pytest.importorskip("duckdb")
    one = duckdb.connect()
    for table in ("customer", "supplier"):
        one.execute(f"CREATE VIEW {table} AS SELECT * FROM '{SF}/{table}.parquet'")
    rows = sorted(map(str, (tuple(r) for r in entry.queries()["distance_join_cu2_su2"](spark, SF).collect())))
    assert rows == sorted(map(str, one.execute(entry.oracle_sql()["distance_join_cu2_su2"]).fetchall()))


def test_arg_extremes_settle_ties(spark, tmp_path):
    duckdb = pytest.importorskip("duckdb")
    rows = [(i, i % 3, None if i % 9 == 0 else float(i * 7 % 4)) for i in range(200)] + [(i, 7, None) for i in (300, 301)]
    customers = spark.createDataFrame(rows, "c_custkey long, c_nationkey int, c_acctbal double")
    customers.coalesce(1).write.parquet(str(tmp_path / "customer.parquet"))
    spark.read.parquet(f"{SF}/nation.parquet").write.parquet(str(tmp_path / "nation.parquet"))  # the text's column names contain this table's
    of = {k: [(b, i) for i, n, b in rows if n == k and b is not None] for k in {r[1] for r in rows}}
    want = sorted((k, max(v, key=lambda x: (x[0], -x[1]))[1] if v else None, min(v)[1] if v else None) for k, v in of.items())
    assert sorted(tuple(r) for r in entry.queries()["aggregate_arg_extremes"](spark, str(tmp_path)).collect()) == want
    one = duckdb.connect(config={"threads": 1})  # with several threads the SQL's own choice among equals changes from run to run
    one.execute(f"CREATE VIEW customer AS SELECT * FROM '{tmp_path}/customer.parquet/*.parquet'")
    assert sorted(one.execute(entry.oracle_sql()["aggregate_arg_extremes"]).fetchall()) == want


def test_clusters_of_occupied_cells(spark):
    spec = CurveSpec("h", 2, 2)
    for keep in ("c0 <> c1 OR c0 = 2", "c0 < 0", "true"):
        points = spark.range(32).selectExpr("cast(id % 4 as int) c0", "cast(id div 4 % 4 as int) c1").where(keep)
        held = set(encode_arrays(list(map(list, zip(*points.collect()))), spec).tolist()) if points.count() else set()
        want = 0
        for lo, hi in all_boxes(spec):
            inside = encode_arrays(list(map(list, zip(*product(*(range(a, b + 1) for a, b in zip(lo, hi)))))), spec).tolist()
            inside = held & set(inside)
            want += sum(v + 1 not in inside for v in inside)
        assert measures.avg_clusters(spark, spec, points=points).first().total == want
    with pytest.raises(ValueError):
        measures.avg_clusters(spark, spec, method="enumerate", points=points)


CLUSTER_QUERIES = [
    ("avg_clusters_h_2d_n1", "orders"),
    ("avg_clusters_h_2d_n2", "orders"),
    ("avg_clusters_h_2d_n3", "orders"),
    ("avg_clusters_h_2d_n4", "orders"),
    ("avg_clusters_h_3d_n1", "lineitem"),
    ("avg_clusters_h_3d_n2", "lineitem"),
    ("avg_clusters_h_3d_n2_closed_form", "lineitem"),
    ("avg_clusters_h_3d_n2_search", "lineitem"),
    ("avg_clusters_h_4d_n2_shape3", "lineitem"),
    ("avg_clusters_h_4d_n2_shape3_as_printed", "lineitem"),
    ("avg_clusters_h_4d_n2_shape3_closed_form", "lineitem"),
]


@pytest.mark.parametrize("name,table", CLUSTER_QUERIES)
def test_clusters_read_their_table(spark, tmp_path, name, table):
    duckdb = pytest.importorskip("duckdb")
    # half of the rows fill less than the grid, which a query that reads the table must notice
    some = {"orders": "o_totalprice < 200000", "lineitem": "l_quantity < 25"}[table]
    spark.read.parquet(f"{SF}/{table}.parquet").where(some).coalesce(1).write.parquet(str(tmp_path / f"{table}.parquet"))
    found = {}
    for folder, files in ((SF, f"{SF}/{table}.parquet"), (str(tmp_path), f"{tmp_path}/{table}.parquet/*.parquet")):
        one = duckdb.connect()
        one.execute(f"CREATE VIEW {table} AS SELECT * FROM '{files}'")
        found[folder] = [tuple(r) for r in entry.queries()[name](spark, folder).collect()]
        assert found[folder] == one.execute(entry.oracle_sql()[name]).fetchall()
    spec, side = registry.CLUSTERS_ON_TABLES[name]
    whole = tuple(measures.avg_clusters(spark, spec, side).first())
    assert found[SF] == [whole] and found[str(tmp_path)][0][0] < whole[0]


def _events(spark, rows):
    return spark.createDataFrame(rows, "event_id long, ts string, user_id long").selectExpr("event_id", "cast(ts as timestamp) ts", "user_id")


def _stream(spark, path, *batches):
    for i, batch in enumerate(batches):
        batch.coalesce(1).write.mode("append").parquet(path)
        time.sleep(1.1)  # files are taken in the order of their times, which have whole seconds
    return spark.readStream.schema(batches[0].schema).option("maxFilesPerTrigger", 1).parquet(path)


def test_streams_drop_late_rows(spark, tmp_path):
    first = _events(spark, [(1, "2024-01-01 00:00:00", 1), (2, "2024-01-03 00:00:00", 1)])
    late = _events(spark, [(3, "2024-01-01 01:00:00", 1), (4, "2024-01-05 00:00:00", 1), (5, "2024-01-09 00:00:00", 1)])
    # a row is late by the watermark of the batch before the last one, so one batch lies between
    stream = _stream(spark, str(tmp_path / "in"), first, _events(spark, [(7, "2024-01-03 02:00:00", 1)]), late, _events(spark, [(6, "2024-01-19 00:00:00", 1)]))
    out = curvestream.drained(curvestream.windowed_cells(stream, late="1 hour")).collect()
    # the late row 3 is in no window; the last window is still open
    assert sorted((r.begins.day, r.n) for r in out) == [(1, 1), (3, 2), (5, 1), (9, 1)]


def test_moves_and_latest_rows(spark, tmp_path):
    first = _events(spark, [(1, "2024-01-01 00:00:00", 5000), (2, "2024-01-01 05:00:00", 5000), (3, "2024-01-01 01:00:00", 5001)])
    then = _events(spark, [(4, "2024-01-01 02:00:00", 7), (5, "2024-01-01 07:00:00", 5000)])
    stream = _stream(spark, str(tmp_path / "in"), first, then)
    out = curvestream.drained(curvestream.moves(stream), "update", ("user_id",)).collect()
    assert sorted((r.user_id, r.n, r.moved) for r in out) == [(7, 1, 0), (5000, 3, 7), (5001, 1, 0)]
    with pytest.raises(ValueError):
        curvestream.drained(stream, "update")


def test_stream_joins(spark, tmp_path):
    events = _events(spark, [(1, "2024-01-01 00:00:00", 5), (2, "2024-01-01 03:00:00", 6), (3, "2024-01-01 00:20:00", 5), (4, "2024-01-01 09:00:00", 5)])
    sites = spark.createDataFrame([(10, 0, 4), (11, 3, 8), (12, 50, 50)], "site_id long, s0 int, s1 int")
    near = curvestream.drained(curvestream.near_sites(_stream(spark, str(tmp_path / "a"), events), sites, 2)).collect()
    assert sorted(tuple(r) for r in near) == [(1, 10, 1), (2, 11, 2), (3, 10, 1)]
    pairs = curvestream.drained(curvestream.followed(_stream(spark, str(tmp_path / "b"), events), _stream(spark, str(tmp_path / "c"), events))).collect()
    assert [tuple(r) for r in pairs] == [(1, 3)]


def test_near_sites_never_broadcasts_events(spark):
    rows = [(i, f"2024-01-{1 + i % 20:02d} {i % 24:02d}:00:00", i * 7 % 50) for i in range(400)]
    events, sites = _events(spark, rows), spark.createDataFrame([(10, 0, 4), (11, 30, 8), (12, -1, 3), (13, 470, 48)], "site_id long, s0 int, s1 int")
    cells = [(r.event_id, r.c0, r.c1) for r in curvestream.encoded_events(events).collect()]
    want = sorted((e, s, abs(x - a) + abs(y - b)) for e, x, y in cells for s, a, b in sites.collect() if abs(x - a) + abs(y - b) <= 9)
    for most, join in ((100_000, "BroadcastHashJoin"), (1, "SortMergeJoin")):  # sites to all, or both sides shuffled
        near = curvestream.near_sites(events, sites, 9, most)
        plan = near._jdf.queryExecution().sparkPlan().toString()
        assert join in plan and "BuildLeft" not in plan
        assert sorted(tuple(r) for r in near.collect()) == want and want


def test_append_and_compact(spark, tmp_path):
    rows = [(i, f"2024-01-{1 + i % 20:02d} {i % 24:02d}:00:00", i * 7 % 50) for i in range(400)]
    stream = _stream(spark, str(tmp_path / "in"), _events(spark, rows[:200]), _events(spark, rows[200:]))
    store = curvestream.appended(stream, str(tmp_path / "store"))
    assert store.count() == 400 and layout.overlapping_files(store, "v").first().overlap > 0
    whole = curvestream.compacted(store)
    assert whole.count() == 400 and layout.overlapping_files(whole, "v").first().overlap == 0
    assert whole.exceptAll(store.drop("batch")).count() == 0


def test_large_boxes_stop_early():
    spec = CurveSpec("h", 16, 3)
    began = time.time()
    capped = ranges.decompose_box(spec, (1000, 2000, 3000), (40000, 50001, 60003), 200)
    assert time.time() - began < 1 and 100 < len(capped) <= 200
    assert all(a <= b for a, b in capped) and all(b + 1 < c for (_, b), (c, _) in zip(capped, capped[1:]))
    inside = encode_arrays([[1000, 40000, 20000], [2000, 50001, 30000], [3000, 60003, 3000]], spec)
    assert all(any(a <= v <= b for a, b in capped) for v in inside.tolist())
    wide = CurveSpec("z", 40, 2)
    assert ranges.decompose_box(wide, (0, 0), (2**39 - 1, 2**39 - 1)) == [(0, 2**78 - 1)]


def test_crowded_cells(spark, monkeypatch):
    """Joins and walks whose rows are dealt to several tasks give what they give in one."""
    from curvewright.operators import nearest as module

    points = spark.range(300).selectExpr("id", "cast(if(id % 3 = 0, 5, id % 16) as int) c0", "cast(if(id % 3 = 0, 5, id div 16 % 16) as int) c1")
    spec = CurveSpec("h", 4, 2)
    boxes = [(1, (0, 0), (5, 5)), (2, (5, 5), (5, 5)), (3, (2, 0), (15, 9))]
    coded = layout.clustered(encode(points, ["c0", "c1"], spec, "v"), "v")
    want = sorted(tuple(r) for r in ranges.range_query_batch(coded, spec, boxes).select("qid", "id").collect())
    q, s = points.where("id < 100"), points.where("id >= 200")
    near = sorted(tuple(r) for r in nearest.nearest(q, s, spec).collect())
    assert near == sorted((r.id, r.site_id, r.dist) for r in nearest.nearest_brute(q, s).collect())
    monkeypatch.setattr(ranges, "ranges_for", lambda df, least=8, each=0: 3)
    assert sorted(tuple(r) for r in ranges.range_query_batch(coded, spec, boxes).select("qid", "id").collect()) == want
    for count in (1, 40):
        monkeypatch.setattr(module, "ranges_for", lambda df, least=8, each=0, count=count: count)
        assert sorted(tuple(r) for r in nearest.nearest(q, s, spec).collect()) == near


def test_entry_and_keys(spark):
    found = entry.queries()
    assert set(entry.oracle_sql()) <= set(found)
    assert entry.entry(spark).count() > 0
    assert found["range_query_h_li2"](spark, SF).count() == found["range_query_z_li2"](spark, SF).count() > 0
