"""What the text operators share: input columns, shared storage, word hashing."""

from __future__ import annotations

import atexit
import ctypes
import gc
import shutil
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


BATCH_ROWS = 1_000


def texts(docs: DataFrame) -> DataFrame:
    """doc_id and the whole text as UTF-8 bytes; a null text counts as empty, other columns go.

    Texts go to Python in Arrow batches of BATCH_ROWS rows at most, as the buffers of larger
    ones would cost executors hundreds of MB.
    """
    conf, key = docs.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(conf.get(key)) <= BATCH_ROWS:
        conf.set(key, str(BATCH_ROWS))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).cast("binary").alias("text"))


def ascii_lower(c: Column) -> Column:
    """Lower-cases A-Z alone."""
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir, which all executors share; where it is unset and all run in one process, a temporary one."""
    sc = spark.sparkContext
    found = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not found:
        if not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = tempfile.mkdtemp(prefix="ga-shared-")
        atexit.register(shutil.rmtree, found, ignore_errors=True)
        spark.conf.set("spark.checkpoint.dir", f"file://{found}")
        found = f"file://{found}"
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(found)
    return found.rstrip("/")


def unused(df: DataFrame, *names: str) -> list[str]:
    """The names, each with as many underscores behind it as it takes to differ from all columns."""
    there, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in there:
            name += "_"
        out.append(name)
    return out


def spread_join(many: DataFrame, few: DataFrame, key: str, parts: int = 16) -> DataFrame:
    """The inner join on key, where many may have very many rows of one key and few has few: each key of many is dealt to
    parts tasks by a hash of its rows, and few's rows go to each of them."""
    one = many.withColumn("_part", F.pmod(F.xxhash64(*many.columns), F.lit(parts)))
    other = few.withColumn("_part", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(parts - 1).cast("long"))))
    return one.join(other, [key, "_part"]).drop("_part")


class Scratch:
    """Tables written in the shared folder: they cut lineage, and a lost executor costs no more than a reread.

    They stay until the program ends, as the result that the caller gets may read them late.
    """

    def __init__(self, spark: SparkSession):
        self.spark, self.root = spark, f"{shared_dir(spark)}/ga-{uuid.uuid4().hex}"
        atexit.register(self.drop)

    def drop(self) -> None:
        try:
            jvm = self.spark.sparkContext._jvm
            path = jvm.org.apache.hadoop.fs.Path(self.root)
            path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
        except Exception:  # noqa: BLE001  the session has ended and its folder with it
            pass

    def put(self, df: DataFrame, name: str) -> DataFrame:
        path = f"{self.root}/{name}"
        df.write.mode("overwrite").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)


_HELD: dict[str, object] = {}


def held(owner: str, make):
    """What an operator keeps in a Python worker from task to task; it ends when another operator comes to the worker."""
    if owner not in _HELD:
        let_go()
        _HELD[owner] = make()
    return _HELD[owner]


def let_go() -> None:
    """Gives memory that an earlier operator held in this worker back to the machine."""
    if _HELD:
        _HELD.clear()
        trim()


def trim() -> None:
    """Returns free memory to the machine, where the C library can."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library: memory stays with the worker
        pass


def trimmed(run):
    """run(batches) for mapInArrow, whose worker keeps no free memory while later stages need it."""

    def whole(batches):
        yield from run(batches)
        trim()

    return whole


class Words:
    """64-bit hashes of the words of many texts at once, straight from an Arrow column's bytes.

    keep: for each of the 256 bytes the byte that it counts as, or None if it stands between
    words.  A word's hash is the sum of its bytes' random numbers times powers of an odd base,
    mixed with its length; a running sum over the bytes gives those of all words together.
    """

    SEGMENT = 1 << 20  # bytes worked at a time; one longer text is worked alone

    def __init__(self, keep: list[int | None]):
        let_go()
        number = np.random.default_rng(20240229).integers(1, 1 << 63, 256, np.uint64) * np.uint64(2) + np.uint64(1)
        self.value = np.array([0 if k is None else number[k] for k in keep], np.uint64)
        self.powers = self.inverse = np.ones(1, np.uint64)

    def _grow(self, n: int) -> None:
        if len(self.powers) < n:
            base, n = 0x9E3779B97F4A7C15, max(n, self.SEGMENT)
            self.powers = np.cumprod(np.r_[np.uint64(1), np.full(n - 1, base, np.uint64)], dtype=np.uint64)
            self.inverse = np.cumprod(np.r_[np.uint64(1), np.full(n - 1, pow(base, -1, 1 << 64), np.uint64)], dtype=np.uint64)

    def __call__(self, column) -> list[np.ndarray]:
        """A row of word hashes for each text of a binary column without nulls."""
        n, kind = len(column), np.int64 if str(column.type).startswith("large") else np.int32
        _, offsets, data = column.buffers()
        at = np.frombuffer(offsets, kind)[column.offset : column.offset + n + 1].astype(np.int64)
        raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.empty(0, np.uint8)
        out: list[np.ndarray] = []
        i = 0
        while i < n:
            j = max(i + 1, int(np.searchsorted(at, at[i] + self.SEGMENT, "right")) - 1)
            out.extend(self._segment(raw[at[i] : at[j]], at[i : j + 1] - at[i]))
            i = j
        return out

    def _segment(self, raw: np.ndarray, at: np.ndarray) -> list[np.ndarray]:
        if len(raw) == 0:
            return [np.empty(0, np.uint64)] * (len(at) - 1)
        self._grow(len(raw))
        v = self.value[raw]
        inside = v != 0
        edge = np.zeros(len(raw) + 1, bool)
        edge[at] = True
        starts = inside.copy()
        starts[1:] &= ~inside[:-1] | edge[1:-1]
        ends = inside.copy()
        ends[:-1] &= ~inside[1:] | edge[1:-1]
        a, b = np.flatnonzero(starts), np.flatnonzero(ends)
        v *= self.powers[: len(v)]
        total = np.cumsum(v, dtype=np.uint64)
        h = total[b] - np.where(a > 0, total[a - 1], np.uint64(0))
        h = mix(h * self.inverse[a] + (b - a + 1).astype(np.uint64))
        cut = np.searchsorted(a, at)
        return [h[cut[k] : cut[k + 1]] for k in range(len(at) - 1)]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def grams(w: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all runs of k words, in order; empty if there are fewer words."""
    n = len(w) - k + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    h = np.zeros(n, np.uint64)
    for i in range(k):
        h = h * np.uint64(0x9E3779B97F4A7C15) + w[i : i + n]
    return mix(h)
