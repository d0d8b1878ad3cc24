"""Shared helpers: folders every executor sees, written tables that cut lineage, and components of link graphs."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import math
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

#: Words of a text are runs of anything but these ASCII white-space characters.
WORD_PATTERN = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tidy() -> None:
    """Give a worker's freed memory back: workers live on from task to task beside the executor's heap."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass


ROWS_AT_ONCE = 1024


@contextlib.contextmanager
def small_batches(spark: SparkSession, rows: int = ROWS_AT_ONCE):
    """Jobs run inside send this many rows at once between an executor and its workers, since rows here hold long texts."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, str(min(rows, int(before) if int(before) > 0 else rows)))
    try:
        yield
    finally:
        spark.conf.set(name, before)


def map_batches(df: DataFrame, make, shape: str) -> DataFrame:
    """Arrow batches of ``df`` through ``make()``, called once for each task: columns as lists in, as lists out (nulls stay None)."""
    schema = to_arrow_schema(T.StructType.fromDDL(shape))

    def run(batches):
        step = make()
        for batch in batches:
            for at in range(0, max(1, batch.num_rows), ROWS_AT_ONCE):
                yield pa.RecordBatch.from_pydict(step(batch.slice(at, ROWS_AT_ONCE).to_pydict()), schema=schema)
        del step
        tidy()

    return df.mapInArrow(run, shape)


def columns_of(rows: list[tuple], names) -> dict[str, list]:
    """Rows as named columns."""
    return dict(zip(names, map(list, zip(*rows)))) if rows else {n: [] for n in names}


def group_batches(df: DataFrame, by: str, step, shape: str) -> DataFrame:
    """Each group of ``by`` as numpy columns through ``step``, one Arrow table in and named columns out."""
    schema = to_arrow_schema(T.StructType.fromDDL(shape))

    def run(table: pa.Table) -> pa.Table:
        out = pa.Table.from_pydict(step(table), schema=schema)
        tidy()
        return out

    return df.groupBy(by).applyInArrow(run, shape)


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir``, or a folder of our own where it is unset (tests on one machine)."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        found = spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = tempfile.mkdtemp(prefix="density-release-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


_SWEPT: set[str] = set()


def tables_dir(spark: SparkSession) -> str:
    """The application's own folder for written tables. It goes when the driver ends: results read from it until then."""
    path = f"{shared_dir(spark)}/tables/{spark.sparkContext.applicationId}"
    if path not in _SWEPT:
        _SWEPT.add(path)
        jvm, conf = spark._jvm, spark._jsparkSession.sessionState().newHadoopConf()

        def sweep() -> None:
            p = jvm.org.apache.hadoop.fs.Path(path)
            with contextlib.suppress(Exception):  # the JVM may have ended before
                p.getFileSystem(conf).delete(p, True)

        atexit.register(sweep)
    return path


def long_ids(df: DataFrame, *names: str) -> None:
    """Ids must be of a whole-number type: refuse others here and not in the middle of a job."""
    kinds = dict(df.dtypes)
    for n in names:
        if kinds[n] not in ("bigint", "int", "smallint", "tinyint"):
            raise TypeError(f"{n} must be of a whole-number type, not {kinds[n]}")


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: lineage ends there, and lost executors cost nothing."""
    spark = df.sparkSession
    path = f"{tables_dir(spark)}/{label}-{uuid.uuid4().hex}"
    with small_batches(spark):
        df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._shared_path = path
    return out


def discard(df: DataFrame) -> None:
    """Delete the files behind a table of ``materialize`` that nothing reads any more."""
    path = getattr(df, "_shared_path", None)
    if path:
        jvm, spark = df.sparkSession._jvm, df.sparkSession
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(p, True)


BITMAP_BITS = 24


def maybe_in(ids: DataFrame, name: str):
    """A filter for columns of the type of ``ids[name]``: false only for values that ``ids`` does not hold.

    A bitmap of hashes of at most ``2**BITMAP_BITS`` bits, whatever the number of values, is built by an aggregation and
    broadcast. Rows that pass still need the exact join; the others need not be shuffled for it.
    """
    bits = 1 << min(BITMAP_BITS, max(10, math.ceil(math.log2(16 * max(1, ids.count())))))
    place = F.pmod(F.xxhash64(name), F.lit(bits))
    words = ids.select(F.shiftright(place, 6).alias("w"), F.expr(f"shiftleft(1L, cast(pmod(xxhash64({name}), {bits}) % 64 AS INT))").alias("m"))
    array = np.zeros(bits // 64, np.uint64)
    for r in words.groupBy("w").agg(F.bit_or("m").alias("m")).collect():  # a row for each 64 bits at most
        array[r["w"]] = np.uint64(r["m"] & 0xFFFFFFFFFFFFFFFF)
    shared = ids.sparkSession.sparkContext.broadcast(array)

    @F.arrow_udf(T.BooleanType())
    def held(at: pa.Array) -> pa.Array:
        h = at.to_numpy(zero_copy_only=False).astype(np.uint64)
        return pa.array((shared.value[h >> np.uint64(6)] >> (h & np.uint64(63)) & np.uint64(1)).astype(bool))

    return lambda column: held(F.pmod(F.xxhash64(column), F.lit(bits)))


def without(docs: DataFrame, dropped: DataFrame, name: str = "doc_id") -> DataFrame:
    """``docs`` without the rows whose ``name`` is in ``dropped``; only rows that may be dropped are shuffled. Nulls stay."""
    held = maybe_in(dropped, name)
    sure, open_ = docs.where(~held(docs[name])), docs.where(held(docs[name]))
    return sure.unionByName(open_.join(dropped.select(name).distinct(), name, "left_anti").select(*docs.columns))


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Connected components of ``edges(a, b)``: rows ``(node, component)``, component the smallest node reachable.

    Alternating large-star and small-star contraction. Each half round is a grouped minimum (combined before the shuffle)
    and an equi-join that AQE may split at a hot node, so no node's neighbours are ever gathered in one row. Every round is
    written to the shared folder, so lost executors and long lineage do not matter. Loops and repeated edges are harmless;
    nodes without an edge do not appear, nor do edges with a null end.
    """
    current = materialize(edges.where("a IS NOT NULL AND b IS NOT NULL AND a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    mark = None
    for _ in range(max_rounds):
        both = current.select("u", "v").unionByName(current.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = (
            large.join(low, "u")
            .select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct("u", F.col("m").alias("v")))).alias("e"))
            .select("e.u", "e.v")
            .where("u <> v")
            .distinct()
        )
        after = materialize(small, "edges")
        seen = after.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        discard(current)
        current = after
        if seen == mark:
            break
        mark = seen
    else:
        raise RuntimeError("component contraction did not settle")
    stars = current.groupBy("u").agg(F.min("v").alias("component")).withColumnRenamed("u", "node")
    roots = stars.select(F.col("component").alias("node"), "component").distinct()
    return stars.unionByName(roots)
