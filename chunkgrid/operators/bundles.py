"""Bundle files: the chunks that one extraction makes for a row stand in one file."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from chunkgrid.operators.chunks import sizes
from chunkgrid.operators.recovery import axis, newest, prefix


def participants(layout: DataFrame) -> DataFrame:
    """(table_id, j, col, moved, left): column col lost ``moved`` rows to the extraction of j and keeps ``left``."""
    n = sizes(layout)
    later = Window.partitionBy("table_id", "col").orderBy(F.col("died").desc_nulls_first()).rowsBetween(Window.unboundedPreceding, -1)
    left = n.select("table_id", "col", F.col("died").alias("j"), F.col("n").alias("moved"), F.coalesce(F.sum("n").over(later), F.lit(0)).alias("left"))
    return left.where("j IS NOT NULL").select("table_id", "j", "col", "moved", "left")


def pack(p: DataFrame) -> DataFrame:
    """(table_id, j, side, col, offset, length) in rows: side 0 holds remainders, side 1 what was pulled out."""
    sides = F.array(F.struct(F.lit(0).alias("side"), F.col("left").alias("length")), F.struct(F.lit(1).alias("side"), F.col("moved").alias("length")))
    m = p.select("table_id", "j", "col", F.explode(sides).alias("x")).select("table_id", "j", "x.side", "col", "x.length").where("length > 0")
    before = Window.partitionBy("table_id", "j", "side").orderBy("col").rowsBetween(Window.unboundedPreceding, -1)
    return m.select("table_id", "j", "side", "col", F.coalesce(F.sum("length").over(before), F.lit(0)).alias("offset"), "length")


def members(p: DataFrame) -> DataFrame:
    """Side-0 members with the extraction that makes them invalid (null: still valid)."""
    nxt = Window.partitionBy("table_id", "col").orderBy("j")
    return p.withColumn("invalid_from", F.lead("j").over(nxt)).where(F.col("left") > 0)


def lifecycle(p: DataFrame) -> DataFrame:
    """(table_id, j, members, live, removed_at) of row-0 bundles: the counter at first and now, and when it reached 0."""
    m = members(p)
    live = F.count_if(F.col("invalid_from").isNull())
    return m.groupBy("table_id", "j").agg(F.count("*").alias("members"), live.alias("live"), F.when(live == 0, F.max("invalid_from")).alias("removed_at"))


def _lives(p: DataFrame) -> DataFrame:
    """Side-0 members with ``gone``: when their bundle is removed (null: it stands)."""
    m = members(p)
    whole = Window.partitionBy("table_id", "j")
    return m.withColumn("gone", F.when(F.count_if(F.col("invalid_from").isNull()).over(whole) == 0, F.max("invalid_from").over(whole)))


def dead_steps(p: DataFrame) -> DataFrame:
    """(table_id, c, step): by how much the rows that stand invalid in bundles change at each extraction."""
    m = _lives(p)
    steps = F.array(F.struct(F.col("invalid_from").alias("c"), F.col("left").alias("step")), F.struct(F.when(F.col("invalid_from").isNotNull(), F.col("gone")).alias("c"), (-F.col("left")).alias("step")))
    return m.select("table_id", F.explode(steps).alias("x")).where("x.c IS NOT NULL").select("table_id", "x.c", "x.step")


def dead_space(p: DataFrame) -> DataFrame:
    """(table_id, t, dead): rows that stand invalid in bundles not yet removed, after each extraction."""
    times = p.select("table_id", F.col("j").alias("c")).distinct()
    return prefix(dead_steps(p), times, "dead").withColumnRenamed("c", "t")


def write(layout: DataFrame, path: str, rows_a_file: int = 4_000_000) -> None:
    """Writes the bundle files that stand after the last interval, and their manifest.

    path/files holds a folder for each table, interval and side: side 1 what its extraction pulled out,
    side 0 the remainders it left, members that have become invalid included, for as long as the bundle
    stands; chunks that nothing was pulled out of are a file of their own, at interval -1 - col. Rows of a
    member stand together, at [offset, offset + length). path/manifest: table_id, j, side, col, offset,
    length, valid. Members of removed bundles are not written.
    """
    p = participants(layout).cache()
    standing = _lives(p).where("gone IS NULL").select("table_id", "j", "col", "left", F.col("invalid_from").isNull().alias("valid"))
    whole = layout.groupBy("table_id", "col").agg(F.count("*").alias("left"), F.count("died").alias("dead")).where("dead = 0")
    whole = whole.select("table_id", (-1 - F.col("col")).alias("j"), "col", "left", F.lit(True).alias("valid"))
    side0 = standing.unionByName(whole)
    pulled = p.select("table_id", "j", "col", F.col("moved").alias("left"), F.lit(True).alias("valid"))
    m = side0.withColumn("side", F.lit(0)).unionByName(pulled.withColumn("side", F.lit(1)))
    before = Window.partitionBy("table_id", "j", "side").orderBy("col").rowsBetween(Window.unboundedPreceding, -1)
    m = m.select("table_id", "j", "side", "col", F.coalesce(F.sum("left").over(before), F.lit(0)).alias("offset"), F.col("left").alias("length"), "valid")
    m.coalesce(8).write.parquet(f"{path}/manifest")
    values = [c for c in layout.columns if c not in ("table_id", "col", "died")]
    rows0 = layout.join(side0, ["table_id", "col"]).where("died IS NULL OR died > j").select("table_id", "j", F.lit(0).alias("side"), "col", *values)
    rows1 = layout.where("died IS NOT NULL").select("table_id", F.col("died").alias("j"), F.lit(1).alias("side"), "col", *values)
    rows = rows0.unionByName(rows1).repartitionByRange("table_id", "j", "side", "col", "key").sortWithinPartitions("table_id", "j", "side", "col", "key")
    rows.write.partitionBy("table_id", "j", "side").option("maxRecordsPerFile", rows_a_file).parquet(f"{path}/files")
    p.unpersist()


def recover(spark: SparkSession, path: str, c: int) -> DataFrame:
    """State (table_id, key, val) at checkpoint c from bundle files: of each row below T - c the members of columns
    up to c, and the valid members of row 0. Folders and columns are pruned; the highest column wins."""
    files = spark.read.parquet(f"{path}/files").where((F.col("col") <= c) & ((F.col("side") == 0) | (F.col("j") > c)))
    valid = spark.read.parquet(f"{path}/manifest").where(F.col("valid") & (F.col("col") <= c) & ((F.col("side") == 0) | (F.col("j") > c)))
    rows = files.join(F.broadcast(valid.select("table_id", "j", "side", "col")), ["table_id", "j", "side", "col"])
    return newest(rows)


def files_accessed(layout: DataFrame) -> DataFrame:
    """(table_id, c, nominal_plain, nominal_bundled, plain, bundled): files of each recovery; the last two count no empty chunks."""
    c = axis(layout)
    t = layout.groupBy("table_id").agg((F.max("col") + 1).alias("t"))
    chunks = sizes(layout)
    last = chunks.groupBy("table_id", "col").agg(F.max("died").alias("home"), F.count_if(F.col("died").isNull()).alias("live"))
    home = last.where("live > 0").select("table_id", "col", F.coalesce("home", -F.col("col") - 1).alias("home"))
    # +1 and -1 marks: a deep chunk is read by c in [col, died), a live one from col on
    deep = chunks.where("died IS NOT NULL").groupBy("table_id", "died").agg(F.min("col").alias("first"))
    bundle0 = home.groupBy("table_id", "home").agg(F.min("col").alias("first"))

    def running(begin, end, name):
        marks = begin if end is None else begin.unionByName(end)
        marks = marks.groupBy("table_id", "c").agg(F.sum("step").alias("step"))
        w = Window.partitionBy("table_id").orderBy("c")
        return c.join(marks, ["table_id", "c"], "left").select("table_id", "c", F.sum(F.coalesce("step", F.lit(0))).over(w).alias(name))

    mark = lambda df, at, step: df.select("table_id", F.col(at).alias("c"), F.lit(step).alias("step"))
    plain = running(mark(chunks, "col", 1), mark(chunks.where("died IS NOT NULL"), "died", -1), "plain")
    rows = running(mark(deep, "first", 1), mark(deep, "died", -1), "deep")
    row0 = running(mark(bundle0, "first", 1), None, "row0")
    i = F.col("c") + 1
    out = plain.join(rows, ["table_id", "c"]).join(row0, ["table_id", "c"]).join(t, "table_id")
    return out.select("table_id", "c", (i + (F.col("t") - i) * i).alias("nominal_plain"), (i + (F.col("t") - i)).alias("nominal_bundled"), "plain", (F.col("deep") + F.col("row0")).alias("bundled"))
