"""Helpers that the corpus operators share: tables, stored intermediates, slices of texts, text hashing on code points."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import io
import tempfile
import uuid
import zipfile
from collections.abc import Callable
from pathlib import Path

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType, _parse_datatype_string

PACKAGE = Path(__file__).resolve().parents[1]
MIX = np.uint64(0x9E3779B97F4A7C15)
SLICE_CHARS = 1 << 17


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that the cluster names in spark.checkpoint.dir; only without one (tests) a folder of our own."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir")
    if named:
        return named
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="checkpoint-"))
    return sc.getCheckpointDir()


def _file(spark: SparkSession, path: str):
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark._jsc.hadoopConfiguration()), where


def ship(spark: SparkSession) -> None:
    """Send this package to the Python workers as an archive, once per session."""
    sc = spark.sparkContext
    if getattr(sc, "_windowed_entailment_sent", False):
        return
    packed = io.BytesIO()
    with zipfile.ZipFile(packed, "w", zipfile.ZIP_DEFLATED) as z:
        for f in sorted(PACKAGE.rglob("*.py")):
            z.write(f, str(Path(PACKAGE.name) / f.relative_to(PACKAGE)))
    path = f"{shared_folder(spark)}/code-{uuid.uuid4().hex}/windowed_entailment_code.zip"
    fs, where = _file(spark, path)
    out = fs.create(where)
    out.write(bytearray(packed.getvalue()))
    out.close()
    sc.addPyFile(path)
    sc._windowed_entailment_sent = True


def checkpoint(df: DataFrame) -> DataFrame:
    """Reliable checkpoint in the shared folder, for small tables and for those that a result still reads."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


class Scratch:
    """Tables of one run, written as Parquet into the shared folder: lineage ends there, columns are compressed, and
    `drop` deletes what later phases do not read."""

    def __init__(self, spark: SparkSession):
        self.spark, self.root, self.paths = spark, f"{shared_folder(spark)}/tables-{uuid.uuid4().hex}", {}

    def store(self, df: DataFrame) -> DataFrame:
        path = f"{self.root}/{len(self.paths)}"
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        self.paths[path] = out
        release(self.spark)  # the exchanges behind the table are not read again
        return out

    def drop(self, *stored: DataFrame) -> None:
        for path, df in list(self.paths.items()):
            if any(df is x for x in stored):
                fs, where = _file(self.spark, path)
                fs.delete(where, True)
        release(self.spark)


def release(spark: SparkSession) -> None:
    """Shuffle files of finished jobs stay until the driver collects the objects that stand for them; a driver that only
    plans makes little garbage, so the end of a phase asks for it."""
    gc.collect()
    spark._jvm.System.gc()


def give_back() -> None:
    """Return freed memory to the system: a worker or driver that lives on would keep the pages of its largest arrays."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only glibc has it
        ctypes.CDLL(None).malloc_trim(0)


def row(df: DataFrame) -> Column:
    """All columns as one struct: no name of theirs can meet one of ours."""
    return F.struct(*(F.col("`" + c.replace("`", "``") + "`") for c in df.columns))


def per_text(df: DataFrame, fn: Callable[[list[str]], list], added: str, text: str = "text", chars: int = SLICE_CHARS) -> DataFrame:
    """The columns of df but `text`, untouched (Arrow, so BIGINT with nulls stays exact), and the columns `added`.

    fn gets the texts of some consecutive rows, about `chars` characters in all (one text at least; null reads as empty), and
    returns one list or array per added column. Memory follows the slice, not the row count of a batch.
    """
    ship(df.sparkSession)
    new = _parse_datatype_string(added)
    kept = [f for f in df.schema.fields if f.name != text]
    names, types = [f.name for f in kept], to_arrow_schema(new).types
    new_names = new.names

    def run(batches):
        for batch in batches:
            column = batch.column(batch.schema.get_field_index(text))
            for at, to in slices(column, chars):
                texts = [t or "" for t in column.slice(at, to - at).to_pylist()]
                got = [x if isinstance(x, pa.Array) else pa.array(x, t) for x, t in zip(fn(texts), types)]
                yield pa.RecordBatch.from_arrays([batch.column(batch.schema.get_field_index(n)).slice(at, to - at) for n in names] + got, names + new_names)
        batch = column = texts = got = None
        give_back()

    return df.mapInArrow(run, StructType([*kept, *new.fields]))


def slices(column: pa.Array, chars: int):
    """(first, last + 1) of rows with about so many bytes of text each."""
    lengths = np.nan_to_num(np.asarray(pa.compute.binary_length(column).to_numpy(zero_copy_only=False), np.float64))
    at = total = 0
    for i, n in enumerate(lengths.tolist()):
        if total and total + n > chars:
            yield at, i
            at, total = i, 0
        total += n + 1
    if at < len(column):
        yield at, len(column)


def held_out(doc_id: str = "doc_id"):
    """The fold that no model may learn from: crc32 of the id as text, remainder 0 by 5."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def mix(h: np.ndarray) -> np.ndarray:
    """Finalise 64-bit hashes so that every output bit depends on every input bit."""
    h = h ^ (h >> np.uint64(33))
    h = h * np.uint64(0xFF51AFD7ED558CCD)
    h = h ^ (h >> np.uint64(33))
    h = h * np.uint64(0xC4CEB9FE1A85EC53)
    return h ^ (h >> np.uint64(33))


class CodePoints:
    """Texts laid end to end as code points, one separator after each; words are runs without white space.

    Hashes of words and of parts of words come from prefix sums of c[i] * A**i modulo 2**64: the sum over a
    slice times A**-start is the polynomial hash of that slice, so all slices cost a few array operations.
    """

    A = 0x2545F4914F6CDD1D
    INVERSE = pow(A, -1, 1 << 64)

    def __init__(self, texts: list[str]):
        joined = "\n".join(texts) + "\n"
        self.code = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)
        lengths = np.fromiter((len(t) + 1 for t in texts), np.int64, len(texts))
        self.text_end = np.cumsum(lengths)
        self.text_start = self.text_end - lengths
        space = (self.code == 32) | ((self.code >= 9) & (self.code <= 13))
        edge = np.diff(space.astype(np.int8), prepend=np.int8(1))
        self.start = np.flatnonzero(edge == -1)
        self.end = np.flatnonzero(edge[1:] == 1) + 1 if len(edge) > 1 else np.zeros(0, np.int64)
        n = len(self.code)
        self.power = _powers(self.A, n)
        self.inverse = _powers(self.INVERSE, n)
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum((self.code.astype(np.uint64) + np.uint64(1)) * self.power, out=self.sums[1:])
        self.first_word = np.searchsorted(self.start, self.text_start)
        self.last_word = np.searchsorted(self.start, self.text_end)

    def slices(self, start: np.ndarray, end: np.ndarray, salt: int = 0) -> np.ndarray:
        h = (self.sums[end] - self.sums[start]) * self.inverse[start]
        return mix(h + np.uint64(salt * int(MIX) % (1 << 64)))


_kept: dict[int, np.ndarray] = {}
KEPT_POWERS = 1 << 18


def _powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n - 1); tables beyond KEPT_POWERS are made for one long text and not kept."""
    got = _kept.get(base)
    if got is None or len(got) < n:
        size = max(KEPT_POWERS, n)
        got = np.full(size, base, np.uint64)
        got[0] = 1
        np.multiply.accumulate(got, out=got)
        if size == KEPT_POWERS:
            _kept[base] = got
    return got[:n]


def runs(texts: list[str], chars: int = SLICE_CHARS):
    """Slices of a list with about so many characters each (one text at least)."""
    at, total = 0, 0
    for i, t in enumerate(texts):
        if total and total + len(t) > chars:
            yield at, i
            at, total = i, 0
        total += len(t) + 1
    if at < len(texts):
        yield at, len(texts)


HEAVY, NARROW = 2000, 1_000_000


def heavy_keys(rows: DataFrame, by: list[str], size: str | None = None) -> DataFrame:
    """The keys with more than one in HEAVY of all rows: at most HEAVY of them, whatever the data. Computed in the query that
    uses them. With `size`, rows has one row per key and its count."""
    counts = rows.select(*by, F.col(size).alias("_n")) if size else rows.groupBy(*by).agg(F.count(F.lit(1)).alias("_n"))
    return counts.where(F.col("_n") * HEAVY > counts.agg(F.sum("_n")).scalar()).select(*by)


def attach(rows: DataFrame, by: list[str], spread: str, values: DataFrame, heavy: DataFrame | None, salts: int = 32) -> DataFrame:
    """Inner join of rows and values (one per key) where a few keys may hold a third of all rows: the heavy ones are
    salted by a hash of the column `spread`, and their values go out once per salt. Without `heavy` (so few rows that one
    task can take them all) a plain join."""
    if heavy is None:
        return rows.join(values, by)
    hot = F.broadcast(heavy.withColumn("_hot", F.lit(True)))
    salted = rows.join(hot, by, "left").withColumn("_salt", F.when(F.col("_hot"), F.pmod(F.xxhash64(spread), F.lit(salts)).cast("int")).otherwise(F.lit(0)))
    copies = values.join(hot, by, "left").withColumn("_salt", F.explode(F.when(F.col("_hot"), F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0)))))
    return salted.drop("_hot").join(copies.drop("_hot"), [*by, "_salt"]).drop("_salt")
