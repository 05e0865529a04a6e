"""Integer cells from attributes of any type, and the bindings of the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from curvewright.session import load


def equi_width(c, lo: float, width: float) -> Column:
    """Cell of a number in cells of equal width."""
    return F.floor((F.col(c) - lo) / width).cast("int")


def scaled(c, factor: int, offset: int = 0) -> Column:
    """Cell of a number that is a multiple of ``1 / factor``; rounding first, as products of doubles are inexact."""
    return (F.round(F.col(c) * factor) - offset).cast("int")


def days_since(c, first: str, width: int = 1) -> Column:
    return F.floor(F.datediff(c, F.lit(first).cast("date")) / width).cast("int")


def hours_since(c, first: str) -> Column:
    return F.floor((F.unix_timestamp(c) - F.unix_timestamp(F.lit(first).cast("timestamp"))) / 3600).cast("int")


def log2_bucket(c) -> Column:
    return F.floor(F.log2(F.greatest(F.col(c), F.lit(1)))).cast("int")


def dictionary(df: DataFrame, c: str, name: str) -> DataFrame:
    """Adds the rank of a value among the distinct ones, from 0; null stays null. The ranks are as many as the values."""
    from pyspark.sql import Window

    distinct = df.select(c).where(F.col(c).isNotNull()).distinct()
    ranks = distinct.select(F.col(c).alias(f"__{name}"), (F.dense_rank().over(Window.orderBy(c)) - 1).cast("int").alias(name))
    return df.join(ranks, df[c] == ranks[f"__{name}"], "left").drop(f"__{name}")


def quantiles(df: DataFrame, c: str, cells: int, name: str, accuracy: int = 10000) -> DataFrame:
    """Adds the cell of a number among ``cells`` of about equal counts."""
    cuts = df.select(F.percentile_approx(c, [i / cells for i in range(1, cells)], accuracy).alias("q"))
    return df.crossJoin(F.broadcast(cuts)).withColumn(name, F.size(F.filter("q", lambda q: q <= F.col(c))).cast("int")).drop("q")


def profile(df: DataFrame, cols: list[str]) -> DataFrame:
    """Least, greatest, distinct and null counts of the columns, in one pass."""
    parts = [x for c in cols for x in (F.min(c).cast("double").alias(f"{c}_min"), F.max(c).cast("double").alias(f"{c}_max"), F.count_distinct(c).alias(f"{c}_distinct"), F.count_if(F.col(c).isNull()).alias(f"{c}_nulls"))]
    return df.agg(*parts)


#: name: (table, bits per axis, key columns, cells by axis, the same in SQL)
BINDINGS = {
    "li2": ("lineitem", 6, ["l_orderkey", "l_linenumber"], [("scaled", "l_quantity", 1, 1), ("scaled", "l_discount", 100)]),
    "li3": ("lineitem", 6, ["l_orderkey", "l_linenumber"], [("scaled", "l_quantity", 1, 1), ("scaled", "l_discount", 100), ("scaled", "l_tax", 100)]),
    "li4": ("lineitem", 6, ["l_orderkey", "l_linenumber"], [("scaled", "l_quantity", 1, 1), ("scaled", "l_discount", 100), ("scaled", "l_tax", 100), ("scaled", "l_linenumber", 1)]),
    "or2": ("orders", 6, ["o_orderkey"], [("days_since", "o_orderdate", "1995-01-01", 38), ("equi_width", "o_totalprice", 0, 7813)]),
    "cu2": ("customer", 5, ["c_custkey"], [("scaled", "c_nationkey", 1), ("equi_width", "c_acctbal", -1000, 344)]),
    "su2": ("supplier", 5, ["s_suppkey"], [("scaled", "s_nationkey", 1), ("equi_width", "s_acctbal", -1000, 344)]),
    "pa2": ("part", 7, ["p_partkey"], [("scaled", "p_size", 1), ("equi_width", "p_retailprice", 900, 1)]),
    "ev2": ("events", 11, ["event_id"], [("hours_since", "ts", "2024-01-01"), ("scaled", "user_id", 1)]),
    "ev3": ("events", 11, ["event_id"], [("hours_since", "ts", "2024-01-01"), ("scaled", "user_id", 1), ("equi_width", "value", 0, 1)]),
}
_MAKERS = {"scaled": scaled, "days_since": days_since, "equi_width": equi_width, "hours_since": hours_since}


def bound(spark, sf_dir: str, name: str) -> tuple[DataFrame, int, list[str]]:
    """A table's key columns and cells ``c0``, ``c1`` ..., with bits per axis and the cells' names. Cells are kept on the grid."""
    table, n, keys, axes = BINDINGS[name]
    top = (1 << n) - 1
    cells = {f"c{j}": F.least(F.greatest(_MAKERS[a[0]](*a[1:]), F.lit(0)), F.lit(top)) for j, a in enumerate(axes)}
    columns = list(dict.fromkeys([*keys, *(a[1] for a in axes)]))
    return load(spark, sf_dir, table, *columns).withColumns(cells).select(*keys, *cells), n, list(cells)


def bound_documents(spark, sf_dir: str) -> tuple[DataFrame, int, list[str]]:
    """Documents on a grid of length (in octaves), language and source; the last two by rank among the distinct ones."""
    docs = load(spark, sf_dir, "documents", "doc_id", "n_chars", "lang", "source").withColumn("c0", log2_bucket("n_chars"))
    ranked = dictionary(dictionary(docs, "lang", "c1"), "source", "c2")
    return ranked.select("doc_id", *(F.least(c, F.lit(31)).alias(c) for c in ("c0", "c1", "c2"))), 5, ["c0", "c1", "c2"]


#: Bindings whose rows fill coarse grids, by axes, and how many cells of each axis they spread over.
FILLED = {2: ("or2", (64, 64)), 3: ("li3", (50, 11, 9)), 4: ("li4", (50, 11, 9, 8))}


def filled(spark, sf_dir: str, k: int, n: int) -> DataFrame:
    """Every row's cell ``c0`` ... on a grid of ``n`` bits: its binding's cells, evenly taken together."""
    name, spans = FILLED[k]
    df, _, cols = bound(spark, sf_dir, name)
    return df.select(*(F.least(F.floor(F.col(c) * (1 << n) / span), F.lit((1 << n) - 1)).cast("int").alias(c) for c, span in zip(cols, spans)))


def filled_sql(k: int, n: int) -> str:
    name, spans = FILLED[k]
    return f"SELECT {', '.join(f'CAST(least(c{j} * {1 << n} // {span}, {(1 << n) - 1}) AS INTEGER) AS c{j}' for j, span in enumerate(spans))} FROM ({bound_sql(name)}) AS b"


DOCUMENTS_SQL = (
    "SELECT doc_id, least(c0, 31) AS c0, least(CASE WHEN lang IS NULL THEN NULL ELSE c1 END, 31) AS c1, least(CASE WHEN source IS NULL THEN NULL ELSE c2 END, 31) AS c2 FROM ("
    "SELECT doc_id, lang, source, CAST(floor(log2(greatest(n_chars, 1))) AS INTEGER) AS c0, CAST(dense_rank() OVER (ORDER BY lang NULLS LAST) - 1 AS INTEGER) AS c1, "
    "CAST(dense_rank() OVER (ORDER BY source NULLS LAST) - 1 AS INTEGER) AS c2 FROM documents) AS ranked"
)

#: Where the embeddings' cells begin, and how wide they are.
EMBEDDING_CELLS = (-0.53, 0.0625)


def bound_embeddings(spark, sf_dir: str, k: int) -> tuple[DataFrame, int, list[str]]:
    """The first ``k`` dimensions of the embeddings in 16 cells each."""
    lo, width = EMBEDDING_CELLS
    e = load(spark, sf_dir, "embeddings", "vec_id", "embedding")
    at = lambda j: F.floor((F.element_at("embedding", j + 1).cast("double") - F.lit(lo)) / width)
    cells = {f"c{j}": F.least(F.greatest(at(j), F.lit(0)), F.lit(15)).cast("int") for j in range(k)}
    return e.withColumns(cells).drop("embedding"), 4, list(cells)


def embeddings_sql(k: int) -> str:
    lo, width = EMBEDDING_CELLS
    cells = ", ".join(f"CAST(least(greatest(floor((CAST(embedding[{j + 1}] AS DOUBLE) - CAST({lo} AS DOUBLE)) / CAST({width} AS DOUBLE)), 0), 15) AS INTEGER) AS c{j}" for j in range(k))
    return f"SELECT vec_id, {cells} FROM embeddings"


def bound_sql(name: str) -> str:
    """The same cells in DuckDB's SQL."""
    table, n, keys, axes = BINDINGS[name]
    forms = {
        "scaled": lambda c, f, o=0: f"CAST(round({c} * {f}) - {o} AS INTEGER)",
        "days_since": lambda c, first, w: f"CAST(floor(date_diff('day', DATE '{first}', CAST({c} AS DATE)) / {w}.0) AS INTEGER)",
        "equi_width": lambda c, lo, w: f"CAST(floor(({c} - ({lo})) / {w}) AS INTEGER)",
        "hours_since": lambda c, first: f"CAST(floor((epoch({c}) - epoch(TIMESTAMP '{first}')) / 3600) AS INTEGER)",
    }
    cells = ", ".join(f"least(greatest({forms[a[0]](*a[1:])}, 0), {(1 << n) - 1}) AS c{j}" for j, a in enumerate(axes))
    return f"SELECT {', '.join(keys)}, {cells} FROM {table}"
