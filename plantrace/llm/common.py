"""Helpers shared by the training-data operators."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or a
    temporary one where the session has none (single machine, as in tests)."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if where:
        return where
    jsc = spark.sparkContext._jsc.sc()
    if jsc.getCheckpointDir().isDefined():
        return jsc.getCheckpointDir().get()
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and the executors share")
    where = tempfile.mkdtemp(prefix="plantrace-")
    spark.sparkContext.setCheckpointDir(where)
    return where


def stored(df: DataFrame, parts: int | None = None) -> DataFrame:
    """df, written to the shared folder and read again: it cuts the lineage and
    survives the loss of executors. Parquet is far smaller than checkpoint()."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/plantrace-{uuid.uuid4().hex}"
    (df.coalesce(parts) if parts else df).write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_stored(df: DataFrame) -> None:
    """Deletes what stored() wrote for df."""
    spark = df.sparkSession
    for path in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        if "/plantrace-" in path:
            p = spark._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def hidden(df: DataFrame) -> tuple[DataFrame, dict[str, str]]:
    """df with its columns under names that clash with none of an operator's own, and those names by column."""
    plain = {c: f"_in{i}" for i, c in enumerate(df.columns)}
    return df.toDF(*plain.values()), plain


def map_texts(df: DataFrame, text: str, compute, new: str, keep: list[str] | None = None, make=None) -> DataFrame:
    """df's columns `keep` (all if None) and the columns of the DDL `new`, which
    replace those of df with the same names.

    compute(texts) gets a list of whole texts (None for null), a few hundred at a
    time, and returns one list or array for each new column. With make, a task
    first calls make() and compute gets what it returned as first argument.
    """
    from pyspark.sql.types import StructField, StructType

    added = StructType.fromDDL(new)
    names = [c for c in dict.fromkeys(keep if keep is not None else df.columns) if c not in added.names]
    sent = df.select(*[df[c].alias(f"_{i}") for i, c in enumerate(names)], df[text].alias("_text"))
    schema = StructType([StructField(c, df.schema[c].dataType, True) for c in names] + added.fields)

    def run(batches):
        import pyarrow as pa
        from pyspark.sql.pandas.types import to_arrow_schema

        to = to_arrow_schema(schema)
        made = make() if make is not None else None
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                texts = part.column(part.num_columns - 1).to_pylist()
                out = compute(texts) if make is None else compute(made, texts)
                columns = [part.column(i).cast(to.field(i).type) for i in range(len(names))]
                columns += [pa.array(v, to.field(len(names) + i).type) for i, v in enumerate(out)]
                yield pa.RecordBatch.from_arrays(columns, schema=to)

    return sent.mapInArrow(run, schema)


def bounded_sample(df: DataFrame, key, most_rows: int, parts: int = 64) -> DataFrame:
    """At most `most_rows` rows of df, about as many where it has more: those whose
    hash of `key` falls into some of the buckets that df is dealt over. A fixed number
    of counts comes to the driver; no task or driver sees more than the sample."""
    from pyspark.sql import functions as F

    n = df.count()
    if n <= most_rows:
        return df
    bucket = F.pmod(F.xxhash64(F.lit("sample"), key), F.lit(-(-n // most_rows) * parts))
    counts = df.select(bucket.alias("b")).where(F.col("b") < 2 * parts).groupBy("b").count().orderBy("b").collect()
    chosen, held = [], 0
    for r in counts:
        if held + r["count"] <= most_rows:
            chosen.append(r.b)
            held += r["count"]
    return df.where(bucket.isin(chosen)) if chosen else df.limit(0)
