"""Shared ground for the training-data operators: scratch tables, row shaping, hashing.

Nothing here knows about the range top-k engine, and the engine never imports
this subpackage.
"""

from __future__ import annotations

import atexit
import ctypes
import re
import tempfile
import uuid
from contextlib import contextmanager

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shipping import ship

#: ASCII white space; every contract of this subpackage cuts words at these.
SPACE = r"\x20\x09-\x0D"
WORD_RE = rf"[^{SPACE}]+"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"

_scratch: dict[str, str] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_root(spark: SparkSession) -> str:
    """A folder all executors share: under ``spark.checkpoint.dir`` where the
    session names one, else (tests, one machine) a temporary folder."""
    app = spark.sparkContext.applicationId
    if app not in _scratch:
        base = spark.conf.get("spark.checkpoint.dir", None)
        if base is None:
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            base = "file://" + tempfile.mkdtemp(prefix="blockrank-")
        _scratch[app] = f"{base.rstrip('/')}/blockrank-{uuid.uuid4().hex}"
        atexit.register(_remove, spark, _scratch[app])
    return _scratch[app]


def _remove(spark: SparkSession, path: str) -> None:
    sc = spark.sparkContext
    if sc._jsc is None or sc._jsc.sc().isStopped():
        return
    jpath = sc._jvm.org.apache.hadoop.fs.Path(path)
    jpath.getFileSystem(sc._jsc.hadoopConfiguration()).delete(jpath, True)


def settle(df: DataFrame, name: str = "t", partition_by: list[str] | None = None) -> DataFrame:
    """Write ``df`` to the shared scratch folder and read it back.

    Cuts lineage like a reliable checkpoint, but columnar and compressed; a
    lost executor costs nothing but the tasks it was running.
    """
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex[:12]}"
    writer = df.write.mode("error")
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    for folders in _records:
        folders.append(path)
    return spark.read.schema(df.schema).parquet(path)


_records: list[list[str]] = []


@contextmanager
def recorded(folders: list[str]):
    """Note in ``folders`` what ``settle`` writes meanwhile, for ``discard``."""
    _records.append(folders)
    try:
        yield
    finally:
        _records.remove(folders)


def discard(spark: SparkSession, folders: list[str], docs: DataFrame) -> None:
    """Delete noted tables, but for those that ``docs`` reads."""
    if not folders:
        return
    read = docs.inputFiles()
    for folder in [f for f in folders if not any(f.rsplit("/", 1)[1] in x for x in read)]:
        _remove(spark, folder)
        folders.remove(folder)


def release(spark: SparkSession, *tables: DataFrame) -> None:
    """Delete settled tables that nothing reads any more."""
    for t in tables:
        for folder in {m[0] for x in t.inputFiles() if (m := re.match(r".*/blockrank-[0-9a-f]{32}/[^/]+", x))}:
            _remove(spark, folder)


BITMAP_BITS = 1 << 25


def bitmap_filter(df: DataFrame, key: str, wanted: DataFrame, wanted_key: str) -> DataFrame:
    """Rows of ``df`` whose key may be in ``wanted``: all that are, and few others.

    The keys are hashed into a bitmap of fixed size (4 MB), so what executors
    get does not grow with the data; with more keys it only lets more through."""
    spark = df.sparkSession
    names = [f"v{uuid.uuid4().hex}" for _ in range(2)]
    bit = F.pmod(F.xxhash64(wanted_key), F.lit(BITMAP_BITS))
    words = wanted.select(bit.alias("bit")).selectExpr("cast(bit div 64 as int) as w", "shiftleft(1L, cast(bit % 64 as int)) as b").groupBy("w").agg(F.bit_or("b").alias("b"))
    full = spark.range(BITMAP_BITS // 64).select(F.col("id").cast("int").alias("w")).join(words, "w", "left").select("w", F.coalesce("b", F.lit(0).cast("long")).alias("b"))
    row = settle(full.groupBy().agg(F.array_sort(F.collect_list(F.struct("w", "b"))).alias("a")).select(F.col("a.b").alias("bits")), "bitmap")
    row.createOrReplaceTempView(names[0])
    df.createOrReplaceTempView(names[1])
    slot = f"pmod(xxhash64({key}), {BITMAP_BITS})"
    out = spark.sql(f"select * from {names[1]} where (shiftright(get((select bits from {names[0]}), cast({slot} div 64 as int)), cast({slot} % 64 as int)) & 1L) = 1L")
    for n in names:
        spark.catalog.dropTempView(n)
    return out


def lower_ascii(text: Column) -> Column:
    """Lower-case A-Z only. ``lower`` is right and fast where all is ASCII."""
    ascii_only = F.length(text) == F.octet_length(text)
    return F.when(ascii_only, F.lower(text)).otherwise(F.translate(text, UPPER, UPPER.lower()))


def crc_mod(doc_id: Column, m: int) -> Column:
    """crc32 of the id as decimal text, modulo ``m`` (a null id counts as empty)."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % m


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit mixing hash, elementwise on uint64 (public splitmix constants)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_kept: dict[str, dict] = {}


def kept(owner: str) -> dict:
    """What a Python worker keeps for later tasks of an operator."""
    return _kept.setdefault(owner, {})


def give_back() -> None:
    """Return what a Python worker has freed to the system: workers live on
    beside a heap that is full by then, and their allocators keep what the largest batch took."""
    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except AttributeError:  # not glibc
        pass


class WordIndex:
    """Words of a task mapped to dense row numbers of side arrays.

    ``learn(words)`` is called once for each batch of new words and fills the
    side arrays, so the cost of tokenising or hashing falls on distinct words
    only. Between batches the index is emptied once it holds ``limit`` words,
    which bounds a worker's memory whatever the text holds.
    """

    def __init__(self, learn, limit: int = 300_000):
        self.learn, self.limit, self.ids = learn, limit, {}

    def start_batch(self) -> None:
        if len(self.ids) > self.limit:
            self.ids = {}

    def __call__(self, words: list[bytes]) -> np.ndarray:
        ids = self.ids
        fresh = set(words).difference(ids)
        if fresh:
            fresh = list(fresh)
            self.learn(fresh, len(ids) == 0)
            base = len(ids)
            ids.update(zip(fresh, range(base, base + len(fresh)), strict=True))
        return np.fromiter(map(ids.__getitem__, words), dtype=np.int64, count=len(words))


def split_words(texts: list[bytes], lower: bool = True) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    """Words at ASCII white space: the distinct ones, the number among them of
    every word of all texts, and how many words each text has."""
    import pyarrow as pa
    import pyarrow.compute as pc

    if not texts:
        return [], np.empty(0, np.int64), np.empty(0, np.int64)
    column = pa.array(texts, pa.binary()).cast(pa.string())
    split = pc.ascii_split_whitespace(pc.ascii_lower(column) if lower else column)
    n = pc.list_value_length(split).to_numpy().astype(np.int64)
    coded = split.flatten().dictionary_encode()
    at, words = coded.indices.to_numpy().astype(np.int64), coded.dictionary.cast(pa.binary()).to_pylist()
    if b"" in words:  # white space at either end of a text leaves an empty piece
        empty = words.index(b"")
        keep = at != empty
        n = np.bincount(np.repeat(np.arange(len(n)), n)[keep], minlength=len(n))
        at = at[keep]
        at -= at > empty
        del words[empty]
    return words, at, n


class Growing:
    """A numpy array that is appended to in pieces."""

    def __init__(self, dtype):
        self.data, self.n = np.empty(1024, dtype), 0

    def clear(self) -> None:
        self.n = 0

    def extend(self, more) -> None:
        more = np.asarray(more, self.data.dtype)
        need = self.n + len(more)
        if need > len(self.data):
            grown = np.empty(max(need, 2 * len(self.data)), self.data.dtype)
            grown[: self.n] = self.data[: self.n]
            self.data = grown
        self.data[self.n : need] = more
        self.n = need

    def view(self) -> np.ndarray:
        return self.data[: self.n]


def ragged(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Positions start, start+1, ... of every run, one run after the other."""
    total = int(lengths.sum())
    if not total:
        return np.empty(0, np.int64)
    ends = np.cumsum(lengths)
    return np.arange(total, dtype=np.int64) + np.repeat(starts - (ends - lengths), lengths)


def text_bytes(column) -> list[bytes]:
    """The UTF-8 bytes of an Arrow string column, null as empty."""
    import pyarrow as pa
    import pyarrow.compute as pc

    kind = pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()
    if not pa.types.is_string(column.type) and not pa.types.is_large_string(column.type):
        column, kind = pc.cast(column, pa.string()), pa.binary()
    return [x or b"" for x in column.cast(kind).to_pylist()]


def runs_of(sizes, limit: int):
    """Index ranges of consecutive items whose sizes sum to about ``limit``."""
    start = total = 0
    for i, n in enumerate(sizes):
        if total and total + n > limit:
            yield start, i
            start, total = i, 0
        total += n
    if start < len(sizes):
        yield start, len(sizes)


def append_columns(df: DataFrame, make, fields: list) -> DataFrame:
    """``df`` with columns computed from Arrow batches.

    ``make()`` runs once in each task and returns a function from a record
    batch to the list of new arrays. A column of ``df`` that has the name of a
    new one is replaced.
    """
    import pyarrow as pa
    from pyspark.sql.types import StructType

    ship(df.sparkSession)
    names = {f.name.lower() for f in fields}
    kept = [c for c in df.columns if c.lower() not in names]
    schema = StructType([df.schema[c] for c in kept] + fields)
    keep_at = [i for i, c in enumerate(df.columns) if c in kept]
    out_names = schema.names

    def run(batches):
        add = make()
        for batch in batches:
            if batch.num_rows:
                new = add(batch)
                yield pa.RecordBatch.from_arrays([batch.column(i) for i in keep_at] + new, names=out_names)
        give_back()

    return df.mapInArrow(run, schema)
