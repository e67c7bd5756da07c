"""Point sets: declared over tables, checked, made canonical.

A canonical frame has pid string, x, y, w, n bigint (and the columns of ``by``): one row a location, with the sum
of weights and the number of rows that it stands for. Merging co-located rows changes no covered weight and makes
ids unique, whatever the source repeats.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

LIMIT = 1 << 60


@dataclass(frozen=True)
class PointSpec:
    """Where points come from: expressions are Spark SQL, ``sql`` the same set in DuckDB."""

    source: str
    x: str
    y: str
    w: str = "1"
    where: str | None = None
    by: dict[str, str] = field(default_factory=dict)
    duck: tuple[str, str, str] | None = None  # x, y, w where DuckDB writes them otherwise
    joins: str = ""  # further SQL after FROM, the same in both

    def sql(self) -> str:
        """A DuckDB query of raw points x, y, w (and the columns of by)."""
        x, y, w = self.duck or (self.x, self.y, self.w)
        by = "".join(f", cast({e} as varchar) as {n}" for n, e in self.by.items())
        where = f" where {self.where}" if self.where else ""
        return f"select cast({x} as bigint) as x, cast({y} as bigint) as y, cast({w} as bigint) as w{by} from {self.source} {self.joins}{where}"


def _blanks(c: str) -> str:
    return f"length({c})-length(replace({c},' ',''))"


_ORDERS = ("datediff(o_orderdate, date'1995-01-01')", "cast(round(o_totalprice*100) as bigint)", "1")
_DUCK_DAY = "date_diff('day', timestamp '1995-01-01', {})"
_EVENT_W = "cast(get_json_object(props, '$.k') as bigint) + 1"
_EVENT_X = "unix_micros(cast(ts as timestamp)) div 1000000 - 1704067200"
_DUCK_EVENT = ("cast(floor(epoch_us(ts)/1000000) as bigint)-1704067200", "round(value*100)", "cast(json_extract(props,'$.k') as bigint)+1")

POINT_SETS: dict[str, PointSpec] = {
    "events_tv": PointSpec("events", _EVENT_X, "round(value*100)", _EVENT_W, duck=_DUCK_EVENT),
    "lineitem_pd": PointSpec("lineitem", "round(l_extendedprice*100)", "datediff(l_shipdate, date'1995-01-01')", "l_quantity", duck=("round(l_extendedprice*100)", _DUCK_DAY.format("l_shipdate"), "l_quantity")),
    "orders_dp": PointSpec("orders", *_ORDERS, duck=(_DUCK_DAY.format("o_orderdate"), "round(o_totalprice*100)", "1")),
    "emb_01": PointSpec("embeddings", "floor(cast(embedding[0] as double)*1e6)", "floor(cast(embedding[1] as double)*1e6)", "label+1", duck=("floor(cast(embedding[1] as double)*1e6)", "floor(cast(embedding[2] as double)*1e6)", "label+1")),
    "docs_len": PointSpec("documents", "n_chars", _blanks("text")),
    "part_ps": PointSpec("part", "round(p_retailprice*100)", "p_size"),
    "cust_na": PointSpec("customer", "c_nationkey", "round(c_acctbal*100)"),
    "supp_na": PointSpec("supplier", "s_nationkey", "round(s_acctbal*100)", joins="join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey", by={"grp": "r_name"}),
    "conv_tl": PointSpec("conversations", "turn", "length(text)"),
    "pages_ul": PointSpec("pages", "length(html)", "length(url)"),
    "docs_q": PointSpec("documents", "n_chars", _blanks("text"), "1 + quality*9 + (1-toxic)", joins="join labels on documents.doc_id = labels.doc_id"),
    "bench_len": PointSpec("benchmark", "length(text)", _blanks("text")),
    "events_uv": PointSpec("events", "user_id", "round(value*100)", by={"grp": "event_type"}, duck=("user_id", "round(value*100)", "1")),
    "events_type": PointSpec("events", _EVENT_X, "round(value*100)", _EVENT_W, by={"grp": "event_type"}, duck=_DUCK_EVENT),
    "lineitem_flag": PointSpec("lineitem", "round(l_extendedprice*100)", "datediff(l_shipdate, date'1995-01-01')", "l_quantity", by={"grp": "l_returnflag"}, duck=("round(l_extendedprice*100)", _DUCK_DAY.format("l_shipdate"), "l_quantity")),
}


def register_views(spark: SparkSession, sf_dir: str, names: list[str]) -> None:
    for name in names:
        spark.read.parquet(f"{sf_dir}/{name}.parquet").createOrReplaceTempView(name)


_TABLES = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"]


def raw_points(spark: SparkSession, sf_dir: str, spec: PointSpec | str) -> DataFrame:
    """x, y, w and the columns of by, a row for each source row; only the columns of the expressions are read."""
    spec = POINT_SETS[spec] if isinstance(spec, str) else spec
    needed = [t for t in _TABLES if t in f"{spec.source} {spec.joins}".replace(".", " ").split()]
    frames = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in needed}
    by = "".join(f", cast({e} as string) as {n}" for n, e in spec.by.items())
    where = f" where {spec.where}" if spec.where else ""
    text = f"select cast({spec.x} as bigint) as x, cast({spec.y} as bigint) as y, cast({spec.w} as bigint) as w{by} from {spec.source} {spec.joins}{where}"
    for t in needed:
        text = text.replace(f"from {t} ", f"from {{{t}}} as {t} ").replace(f"join {t} ", f"join {{{t}}} as {t} ")
    return spark.sql(text + " ", **frames) if "{" in text else spark.sql(text)


def checked(points: DataFrame, on_bad: str = "error") -> DataFrame:
    """Rows that are no points (a null or non-finite coordinate or weight, a weight of zero or less, a coordinate
    too large for sums) fail the query where they are met, or are dropped."""
    bad = F.lit(False)
    for c in ("x", "y", "w"):
        v = F.col(c)
        kind = points.schema[c].dataType.typeName()
        bad = bad | v.isNull() | (F.abs(v) > LIMIT)
        if kind in ("double", "float"):
            bad = bad | F.isnan(v)
    bad = F.coalesce(bad | (F.col("w") <= 0), F.lit(True))
    if on_bad == "drop":
        return points.where(~bad)
    if on_bad != "error":
        raise ValueError(on_bad)
    return points.withColumn("w", F.when(bad, F.raise_error(F.lit("not a point: a null, a NaN, a coordinate out of range or a weight that isn't positive"))).otherwise(F.col("w")))


def coalesce_points(points: DataFrame, by: list[str] | tuple[str, ...] = ()) -> DataFrame:
    """Canonical points: one row a location (map-side partial sums)."""
    n = F.sum("n") if "n" in points.columns else F.count("*")
    merged = points.groupBy(*by, "x", "y").agg(F.sum("w").cast("bigint").alias("w"), n.cast("bigint").alias("n"))
    return merged.select(F.concat_ws("|", "x", "y").alias("pid"), *by, "x", "y", "w", "n")


def load_points(spark: SparkSession, sf_dir: str, spec: PointSpec | str, *, on_bad: str = "error", unit: bool = False) -> DataFrame:
    spec = POINT_SETS[spec] if isinstance(spec, str) else spec
    raw = checked(raw_points(spark, sf_dir, spec), on_bad)
    return coalesce_points(raw.withColumn("w", F.lit(1).cast("bigint")) if unit else raw, list(spec.by))


def rescale(points: DataFrame, top: int = 10**9) -> DataFrame:
    """Both axes stretched to 0..top, as integers; one aggregation of four numbers, no collect."""
    ends = points.agg(*(f(c).alias(f"{n}{c}") for c in "xy" for n, f in (("lo", F.min), ("hi", F.max))))
    at = {k: ends.select(k).scalar() for k in ends.columns}
    out = points
    for c in "xy":
        span = F.greatest(at[f"hi{c}"] - at[f"lo{c}"], F.lit(1))
        exact = ((F.col(c) - at[f"lo{c}"]).cast("decimal(19,0)") * F.lit(top).cast("decimal(10,0)")).cast("decimal(30,0)")
        out = out.withColumn(c, F.floor(exact / span.cast("decimal(19,0)")).cast("bigint"))
    return coalesce_points(out.drop("pid"), [c for c in points.columns if c not in ("pid", "x", "y", "w", "n")])


def shifted(points: DataFrame, dx: int, dy: int) -> DataFrame:
    moved = points.withColumn("x", F.col("x") + dx).withColumn("y", F.col("y") + dy)
    return moved.withColumn("pid", F.concat_ws("|", "x", "y"))


def swapped(points: DataFrame) -> DataFrame:
    moved = points.withColumns({"x": F.col("y"), "y": F.col("x")})
    return moved.withColumn("pid", F.concat_ws("|", "x", "y"))


def quantised(points: DataFrame, step: int) -> DataFrame:
    """Coordinates rounded down to multiples of step; rows that meet are merged."""
    out = points
    for c in "xy":
        out = out.withColumn(c, F.col(c) - F.pmod(F.col(c), F.lit(step).cast("bigint")))
    return coalesce_points(out.drop("pid"), [c for c in points.columns if c not in ("pid", "x", "y", "w", "n")])


def adversarial_points(spark: SparkSession, n: int) -> DataFrame:
    """Raw points on which global sampling fails: all isolated for boxes of side 1, but for one pair at a place."""
    lonely = spark.range(n).select((F.col("id") * 10).alias("x"), (F.col("id") * 7 % n * 10).alias("y"), F.lit(1).cast("bigint").alias("w"))
    return lonely.union(spark.range(1).select((F.col("id") * 0).alias("x"), (F.col("id") * 0).alias("y"), F.lit(1).cast("bigint")))


def frame_of(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    """Raw points from tuples (x, y[, w])."""
    return spark.createDataFrame([(r[0], r[1], r[2] if len(r) > 2 else 1) for r in rows], "x bigint, y bigint, w bigint")


def read_points(spark: SparkSession, path: str, fmt: str = "parquet", *, x: str = "x", y: str = "y", w: str = "1", where: str | None = None, schema: str | None = None, **options) -> DataFrame:
    """Raw points from files of any format that Spark reads; filters and columns reach the scan."""
    reader = spark.read.options(**options).format(fmt)
    df = (reader.schema(schema) if schema else reader).load(path)
    df = df.where(where) if where else df
    return df.select(F.expr(x).cast("bigint").alias("x"), F.expr(y).cast("bigint").alias("y"), F.expr(w).cast("bigint").alias("w"))
