"""Small helpers that the operators of this subpackage share."""

from __future__ import annotations

import atexit
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# The white space the contracts name, [\x20\x09-\x0D].
WHITE = " \t\n\x0b\x0c\r"

_WRITTEN: list = []


#: Bytes of rows that are handed to a Python worker at once; by rows alone, ten thousand very long texts would be one batch.
BATCH = "8m"


def bound_batches(spark: SparkSession) -> None:
    """From now on batches for Python workers are bounded by bytes too, unless the session has a bound of its own."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark.conf.get(key, None) is None:
        spark.conf.set(key, BATCH)


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables."""
    bound_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def whole_text(column: str) -> Column:
    """The text with null read as empty."""
    return F.coalesce(F.col(column).cast("string"), F.lit(""))


def text_tag(text: Column) -> Column:
    """Eight bytes that tell apart texts of rows which repeat an id."""
    return F.xxhash64(text)


def ascii_fold_key(text: Column) -> Column:
    """A string that two texts share exactly if they agree once A-Z is lowered.

    It is not the lowered text itself.  Each UTF-8 byte becomes one character,
    then everything is lowered.  Lead bytes C0-DE may thereby turn into E0-FE,
    which loses nothing, as the number of continuation bytes that follow still
    tells which it was.  ASCII stays ASCII and the rest stays outside it, so
    patterns over ASCII classes split it as they split the text.  Many times
    faster than ``translate``, which looks up every character.
    """
    return F.lower(F.decode(text.cast("binary"), "ISO-8859-1"))


def sha256_hex(text: Column) -> Column:
    return F.sha2(text.cast("binary"), 256)


def without(df: DataFrame, *names: str) -> DataFrame:
    """df less the columns whose names an operator is about to use."""
    return df.drop(*[c for c in df.columns if c.lower() in {n.lower() for n in names}])


def shared_dir(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir, which driver and executors share."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        import tempfile

        found = f"file://{tempfile.mkdtemp(prefix='treesieve-')}"
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    """A path in the shared folder, deleted when the driver ends."""
    path = f"{shared_dir(spark)}/treesieve/{uuid.uuid4().hex}/{name}"
    if not _WRITTEN:
        atexit.register(_clean)
    _WRITTEN.append((spark, path))
    return path


def _clean() -> None:
    for spark, path in _WRITTEN:
        try:
            drop_path(spark, path)
        except Exception:  # noqa: BLE001  the JVM may be gone by now
            pass


def drop_path(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


@contextmanager
def shuffles_given_back(spark: SparkSession) -> Iterator[None]:
    """Inside, a query's shuffle files go when it ends; else they stay until the driver happens to collect its garbage."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(key)
        else:
            spark.conf.set(key, before)


def materialize(df: DataFrame, name: str, *, codec: str = "zstd") -> DataFrame:
    """df written to the shared folder and read again, which cuts its lineage; what it shuffled is given back.

    Lost executors cost nothing here: the files are not theirs.
    """
    bound_batches(df.sparkSession)
    path = new_path(df.sparkSession, name)
    with shuffles_given_back(df.sparkSession):
        df.write.option("compression", codec).parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._written_at = path  # for give_back()
    return out


def give_back(written: DataFrame) -> None:
    """Deletes the files of a materialized table that nothing reads any more."""
    drop_path(written.sparkSession, written._written_at)


#: Written tables up to so many bytes, as their files and rows tell, are sent to every executor.
SENT_BYTES = 32 << 20


def few(written: DataFrame) -> DataFrame:
    """A written table of narrow rows, marked to be sent to the executors if it is small; else as it is."""
    wide = 8 * (2 + len(written.columns))
    small = input_bytes(written) <= SENT_BYTES and written.count() * wide <= SENT_BYTES
    return F.broadcast(written) if small else written


def one_of_each(docs: DataFrame, found: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """The row of docs with the least id of each part; of rows with that id the one of least text_tag; of equal ones one.

    found has (id, tag, part) of every row of docs.  Texts are not shuffled as
    long as the rows that go are few enough to be sent to the executors.
    """
    known = F.when(F.col("id").isNull(), 1).otherwise(0)  # a null id only where there is no other
    found = materialize(found.select("id", "tag", "part"), "parts")
    heads = found.groupBy("part").agg(F.min(F.struct(known.alias("null"), F.col("id"), F.col("tag"))).alias("h"), F.count("*").alias("n"))
    several = materialize(heads.where("n > 1").select("part", F.col("h.id").alias("__id"), F.col("h.tag").alias("__tag")), "heads")
    rest = found.join(few(several), "part")
    rest = rest.where(~(F.col("id").eqNullSafe(F.col("__id")) & (F.col("tag") == F.col("__tag"))))
    gone = materialize(rest.select(F.col("id").alias("__id"), F.col("tag").alias("__tag")).distinct(), "gone")
    rows = docs.withColumn("__tag_of", text_tag(whole_text(text_col)))
    kept = rows.join(few(gone), F.col(id_col).eqNullSafe(F.col("__id")) & (F.col("__tag_of") == F.col("__tag")), "left_anti")
    repeats = found.groupBy("id", "tag").count().where("count > 1").select(F.col("id").alias("__id"), F.col("tag").alias("__tag"))
    repeats = materialize(repeats, "repeats")
    if repeats.head(1):  # of equal rows one stays; only these are dealt out
        again = F.col(id_col).eqNullSafe(F.col("__id")) & (F.col("__tag_of") == F.col("__tag"))
        once = kept.join(few(repeats), again, "left_semi").dropDuplicates([id_col, "__tag_of"])
        kept = kept.join(few(repeats), again, "left_anti").unionByName(once)
    return kept.drop("__tag_of")


def input_bytes(df: DataFrame) -> int:
    """The optimizer's estimate of df's size; where it has none, as after joins, the bytes of its texts, counted."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    if size < 1 << 50:
        return size
    texts = [c for c, kind in df.dtypes if kind in ("string", "binary")]
    width = sum((F.coalesce(F.octet_length(c), F.lit(0)) for c in texts), F.lit(8 * len(df.columns)))
    return df.agg(F.coalesce(F.sum(width.cast("bigint")), F.lit(0))).first()[0]


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def partitions_for(df: DataFrame, bytes_each: int) -> int:
    """Partitions of about bytes_each of df, at least the session's."""
    return max(shuffle_partitions(df.sparkSession), -(-input_bytes(df) // bytes_each))
