"""What the operators share: reading tables, staging results, cutting batches.

Operators take DataFrames and select the columns they need first, or give all
columns private names, so extra columns (whatever their names) never reach them.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that a Python worker turns into word lists at once.
SLICE_BYTES = 1_000_000

_own_dir: list[str] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a local one only where none is named."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    own = spark.sparkContext._jsc.sc().getCheckpointDir()
    named = named or (own.get() if own.isDefined() else None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise RuntimeError("name a folder that driver and executors share in spark.checkpoint.dir")
    if not _own_dir:
        _own_dir.append(tempfile.mkdtemp(prefix="depviews-"))
    return f"file://{_own_dir[0]}"


def new_folder(spark: SparkSession, what: str) -> str:
    path = f"{shared_dir(spark)}/depviews-{what}-{uuid.uuid4().hex}"
    atexit.register(_remove, spark, path)
    return path


def _remove(spark: SparkSession, path: str) -> None:
    try:
        jvm = spark.sparkContext._jvm
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
    except Exception:  # the session may be gone at exit; the folder is scratch
        return


def staged(df: DataFrame, what: str) -> DataFrame:
    """df written to the shared folder and read again: cuts lineage, survives lost executors."""
    path = new_folder(df.sparkSession, what)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.staged_at = path
    return out


def discard(df: DataFrame) -> None:
    """Removes what staged() wrote, once nothing reads it any more."""
    _remove(df.sparkSession, df.staged_at)


def fixed_order(df: DataFrame) -> DataFrame:
    """df itself if every task reads its rows from files in their order; else staged, so that a repeated task sees the same rows."""
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    plain = all(line.lstrip(" :+-").split(" ")[0] in ("Project", "Filter") or line.lstrip(" :+-").startswith(("Relation", "LocalRelation", "LogicalRDD")) for line in plan.splitlines())
    return df if plain else staged(df, "rows")


def with_value(rows: DataFrame, values: DataFrame, key: str, heavy: int = 1024) -> DataFrame:
    """rows with the other columns of values (one row a key), null where there is none.

    Keys that hold over 1 / heavy of all rows are fewer than `heavy`: their values are
    broadcast. Rows without a key are not dealt out at all.
    """
    keyed = rows.where(F.col(key).isNotNull())
    counts = keyed.groupBy(F.col(key).alias("_hot")).agg(F.count(F.lit(1)).alias("_n"))
    total = keyed.count()
    hot = counts.where(F.col("_n") * heavy > total).select("_hot")
    some = F.broadcast(hot.join(values, F.col("_hot") == F.col(key), "left").drop(key))
    added = [c for c in values.columns if c != key]
    light = keyed.join(F.broadcast(hot), F.col(key) == F.col("_hot"), "left_anti").join(values, key, "left").select(*rows.columns, *added)
    heavy_rows = keyed.join(some, F.col(key) == F.col("_hot")).select(*rows.columns, *added)
    none = rows.where(F.col(key).isNull()).select(*rows.columns, *[F.lit(None).cast(values.schema[c].dataType).alias(c) for c in added])
    return light.unionByName(heavy_rows).unionByName(none)


def private(docs: DataFrame, *wanted: str) -> tuple[DataFrame, list[str]]:
    """docs with columns c0, c1, ..., and the names that the wanted ones got (same name first, then whatever the case): no name can clash."""
    names = docs.columns
    low = [n.lower() for n in names]
    found = [names.index(w) if w in names else low.index(w.lower()) if w.lower() in low else -1 for w in wanted]
    if min(found, default=0) < 0:
        raise ValueError(f"no column {wanted[found.index(-1)]}")
    return docs.toDF(*[f"c{i}" for i in range(len(names))]), [f"c{i}" for i in found]


def public(df: DataFrame, names: list[str], *added: str) -> DataFrame:
    """The private columns under their own names, then the added ones; own columns of an added one's name give way."""
    taken = {a.lower() for a in added}
    return df.select(*[F.col(f"c{i}").alias(n) for i, n in enumerate(names) if n.lower() not in taken], *added)


def slices(batch, column: str, most: int = SLICE_BYTES):
    """Cuts an Arrow batch into runs of rows whose texts hold about `most` bytes."""
    import numpy as np
    import pyarrow as pa
    import pyarrow.compute as pc

    if not batch.num_rows:
        return
    size = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    part = np.cumsum(size) // most
    cuts = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), batch.num_rows]
    for a, b in zip(cuts, cuts[1:]):
        if b > a:
            yield batch.slice(a, b - a)
    pa.default_memory_pool().release_unused()  # an idle worker holds no more than it needs


def utf8(batch, column: str) -> list[bytes]:
    """The column's texts as UTF-8 bytes; null is empty."""
    import pyarrow as pa

    return [x or b"" for x in batch.column(column).cast(pa.binary()).to_pylist()]


#: Maps every ASCII byte that is no letter or digit to a space.
ALNUM = bytes(c if c >= 0x80 or chr(c).isalnum() else 0x20 for c in range(256))


def alnum_words(data: bytes) -> list[bytes]:
    """Runs of letters, digits and non-ASCII characters, A-Z lower-cased."""
    return data.lower().translate(ALNUM).split()


def space_words(data: bytes) -> list[bytes]:
    """Runs between space, tab, line feed, vertical tab, form feed and carriage return, A-Z lower-cased."""
    return data.lower().split()


def hashed(words: list[bytes]):
    """64-bit hashes of words, the same in every process."""
    import numpy as np
    from pandas.util import hash_array

    if not words:
        return np.zeros(0, np.uint64)
    return hash_array(np.array(words, dtype=object), categorize=False)


def gram_hashes(h, k: int):
    """Rolling hashes of the k-grams of a hash sequence, order-sensitive and mixed."""
    import numpy as np

    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for i in range(k):
        out = out * np.uint64(0x9E3779B97F4A7C15) + h[i : i + n]
    out ^= out >> np.uint64(31)
    out *= np.uint64(0xD6E8FEB86659FD93)
    out ^= out >> np.uint64(29)
    return out
