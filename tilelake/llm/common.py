"""Helpers the operators share: sources, ASCII case folding, checkpoints, bounded prefilters."""

from __future__ import annotations

import contextlib
import ctypes
import string
import tempfile

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = string.ascii_uppercase, string.ascii_lowercase

#: Fixed: the separators between words, as the query contracts state them.
WORD_SEPARATORS = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def give_back() -> None:
    """Return the memory that a finished task's worker no longer uses, which other operators' tasks may need."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only that C library has the call
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def text_slices(batches, size: int = 1 << 21):
    """The batches cut into runs of rows with about `size` bytes of text, or one row where its text is longer.

    Spark hands over as many as 10,000 rows at once; lists made of all of their texts would outgrow a worker.
    """
    for batch in batches:
        lengths = pc.fill_null(pc.binary_length(batch.column("text")), 0).to_pylist()
        start = total = 0
        for at, n in enumerate(lengths):
            if total and total + n > size:
                yield batch.slice(start, at - start)
                start, total = at, 0
            total += n
        if start < batch.num_rows:
            yield batch.slice(start)


def split_column(texts, split) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """Parts of each text as numbers: the number of each part in turn, how many parts each text has, the distinct parts.

    split turns an Arrow array of strings into lists of parts; empty parts are left out. Nothing here makes a Python
    object for a part, and only distinct parts need work afterwards.
    """
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    lists = split(pc.fill_null(texts, ""))
    coded = lists.flatten().dictionary_encode()
    codes = coded.indices.to_numpy()
    ends = lists.offsets.to_numpy()
    ends = ends - ends[0]
    distinct = coded.dictionary
    blank = pc.index(distinct, pa.scalar("", distinct.type)).as_py()
    if blank >= 0:
        full = codes != blank
        ends = np.append(0, np.cumsum(full))[ends]
        # The empty part goes to the end of the list of distinct ones, and from there out.
        codes = codes[full]
        codes = codes - (codes > blank)
        distinct = pa.concat_arrays([distinct.slice(0, blank), distinct.slice(blank + 1)])
    return codes, np.diff(ends), distinct


def words_of_column(texts, lower: bool = True) -> tuple[np.ndarray, np.ndarray, list[bytes]]:
    """split_column for words, which stand between ASCII white space, after lower-casing A-Z; distinct ones as bytes."""
    fold = pc.ascii_lower if lower else (lambda x: x)
    codes, sizes, distinct = split_column(texts, lambda x: pc.ascii_split_whitespace(fold(x)))
    return codes, sizes, distinct.cast(pa.binary()).to_numpy(zero_copy_only=False).tolist()


def sorted_distinct(values: np.ndarray) -> np.ndarray:
    """The distinct values in order; numpy's own way by a hash table is slower for so many distinct ones."""
    values = np.sort(values)
    return values[np.append(True, values[1:] != values[:-1])] if len(values) else values


def word_hashes(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))


def ascii_lower(column):
    """Lower-case A-Z and nothing else."""
    return F.translate(column, UPPER, LOWER)


def _own_folder(spark: SparkSession) -> str:
    """A folder for one machine; on a cluster executors would write where no other machine can read, so it is refused."""
    master = spark.sparkContext.master
    if master != "local" and not master.startswith("local["):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    return "file://" + tempfile.mkdtemp(prefix="tilelake-")


def durable(df: DataFrame) -> DataFrame:
    """Cut the lineage with a reliable checkpoint in the cluster's shared folder."""
    context = df.sparkSession.sparkContext
    if not context.getCheckpointDir():
        context.setCheckpointDir(context.getConf().get("spark.checkpoint.dir") or _own_folder(df.sparkSession))
    return df.checkpoint()


def shared_folder(spark: SparkSession) -> str:
    """The folder that every executor sees: spark.checkpoint.dir, or one of our own where it is unset."""
    return (
        spark.sparkContext.getConf().get("spark.checkpoint.dir")
        or spark.sparkContext.getCheckpointDir()
        or _own_folder(spark)
    )


def passing(spark: SparkSession, path: str) -> str:
    """path, which is deleted when the application ends: what is in it is read lazily until then."""
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(place)
    return path


def free_name(df: DataFrame, name: str) -> str:
    """name, with as many underscores after it as make it no column of df."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def join_apart(
    rows: DataFrame, other: DataFrame, keys: list[str], how: str = "inner", parts: int = 1000, bearable: int = 2000
) -> DataFrame:
    """rows (a durable table) joined with other, which has at most one row for each key.

    Keys that hold more than one in `parts` of all rows are fewer than `parts`, so their rows of `other` are broadcast
    and their rows of `rows` stay where they are; only the rest is dealt by key. A hot key thus burdens no task. Keys of
    no more than `bearable` rows are never hot.
    """
    total = rows.count()
    counts = rows.dropna(subset=keys).groupBy(*keys).agg(F.count(F.lit(1)).alias("_n"))
    heavy = counts.where(F.col("_n") > max(bearable, total // parts)).select(*keys).toArrow() if total > bearable else None
    if not heavy:
        return rows.join(other, keys, how)
    marks = F.broadcast(rows.sparkSession.createDataFrame(heavy))
    near = other.join(marks, keys, "left_semi")
    hot = rows.join(marks, keys, "left_semi").join(F.broadcast(near), keys, how)
    return hot.unionByName(rows.join(marks, keys, "left_anti").join(other, keys, how))


def without(docs: DataFrame, lost: DataFrame, id_: str, same) -> DataFrame:
    """Rows of docs that match no row of lost, with all their columns.

    lost has the column id_, and same(docs, lost) is the condition of a match, which implies docs.doc_id <=> lost.id_.
    Only rows whose doc_id may be in lost are moved; the others are known by a filter of a fixed size.
    """
    mark = free_name(docs, "_maybe")
    marked = maybe_among(docs, lost.select(id_), "doc_id", mark=mark)
    stay = marked.where(f"NOT `{mark}`").drop(mark)
    rest = marked.where(f"`{mark}`").drop(mark)
    return stay.unionByName(rest.join(lost, same(rest, lost), "left_anti"))


def maybe_among(df: DataFrame, ids: DataFrame, key: str, bits: int = 1 << 23, mark: str | None = None) -> DataFrame:
    """Rows of df whose key may be in ids (one column), or all rows with that as a boolean column `mark`.

    A Bloom-like filter of a fixed size: ids are hashed on a bitmap of `bits` bits, held as bits/32768 rows of 4 KB, so
    what is broadcast is at most bits/8 bytes whatever the data. Rows it lets through must still be joined; it only keeps
    rows that cannot match out of the shuffle. A null key is like any other.
    """
    (id_name,) = ids.columns
    spot = lambda c: F.pmod(F.xxhash64(c), F.lit(bits)) + 1
    maps = (
        ids.select(spot(F.col(id_name)).alias("_spot"))
        .groupBy(F.bitmap_bucket_number("_spot").alias("_bucket"))
        .agg(F.bitmap_construct_agg(F.bitmap_bit_position("_spot")).alias("_bits"))
    )
    at, bucket, held = (free_name(df, x) for x in ("_at", "_bucket", "_bits"))
    maps = maps.select(F.col("_bucket").alias(bucket), F.col("_bits").alias(held))
    bit = F.expr(
        f"getbit(cast(conv(hex(substring({held}, cast({at} div 8 as int) + 1, 1)), 16, 10) as int), cast({at} % 8 as int)) = 1"
    )
    where = df.withColumns({bucket: F.bitmap_bucket_number(spot(df[key])), at: F.bitmap_bit_position(spot(df[key]))})
    joined = where.join(F.broadcast(maps), bucket, "left" if mark else "inner")
    if mark:
        return joined.withColumn(mark, F.coalesce(bit, F.lit(False))).drop(at, bucket, held)
    return joined.where(bit).drop(at, bucket, held)
