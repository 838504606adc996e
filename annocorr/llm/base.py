"""What the corpus operators share: durable steps, whole-text tokens, hashed words."""
from __future__ import annotations

import contextlib
import ctypes
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes that separate words: space, and tab to carriage return.
SPACE_BYTES = b"\x20\x09\x0a\x0b\x0c\x0d"
WORD = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: Bytes of text that a Python worker holds expanded at once (a longer document goes alone).
CHUNK_BYTES = 1 << 18


# ---------------------------------------------------------------- durable steps
#: Of the execution that writes a step: its shuffle files go with its end, Arrow batches are bounded by bytes too.
STEP_SETTINGS = {"spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true", "spark.sql.execution.arrow.maxBytesPerBatch": str(8 << 20)}


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir``. Unset, a temporary one of a single machine's Spark."""
    given = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if given:
        return given.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    chosen = getattr(spark.sparkContext, "_own_shared_dir", None)
    if chosen is None:
        chosen = "file://" + tempfile.mkdtemp(prefix="shared-steps-")
        spark.sparkContext._own_shared_dir = chosen
    return chosen


@contextlib.contextmanager
def settings(spark: SparkSession, values: dict[str, str]):
    """Session settings for the time of a block."""
    before = {k: spark.conf.get(k, None) for k in values}
    try:
        for k, v in values.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def durable(df: DataFrame, name: str) -> DataFrame:
    """Write a step to the shared folder and read it again: lineage ends, a lost executor costs nothing."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    with settings(spark, STEP_SETTINGS):
        df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._step = path
    return out


def forget(*steps: DataFrame) -> None:
    """Delete steps that nothing reads any more."""
    for step in steps:
        path = step.sparkSession._jvm.org.apache.hadoop.fs.Path(step._step)
        path.getFileSystem(step.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(path, True)


#: Longs of 8 bytes up to which a list is broadcast; beyond, its join shuffles.
BROADCAST_LONGS = 500_000


def few(rows: DataFrame, longs: Column | None = None) -> DataFrame:
    """A list, to be broadcast where it has been counted to be short; ``longs`` is the size of a row in longs (1)."""
    size = rows.agg(F.sum(F.lit(1) if longs is None else longs)).first()[0] or 0
    return F.broadcast(rows) if size <= BROADCAST_LONGS else rows


def give_back() -> None:
    """Return a Python worker's free memory to the system: Arrow's pool, and the allocator's where it can be told to."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# ---------------------------------------------------------------- native text columns
def ascii_lower(text: Column) -> Column:
    return F.translate(text, UPPER, LOWER)


def n_words(text: Column) -> Column:
    """Number of words of a text; null counts 0. Separators map to a space, runs of other characters to one mark."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def held_out(doc_id: Column) -> Column:
    """Fold of a document: its id's CRC-32 leaves 1 when divided by 3. A null id counts as empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 3 == 1


# ---------------------------------------------------------------- hashed words
_R = 0x9E3779B97F4A7C15
_RINV = pow(_R, -1, 1 << 64)
_tables: dict[str, np.ndarray] = {}

_sep = np.zeros(256, bool)
_sep[list(SPACE_BYTES)] = True
_low = np.arange(256, dtype=np.uint64) + 1
_low[65:91] += 32


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """R**i and R**-i modulo 2**64 for i < n."""
    if "pow" not in _tables or len(_tables["pow"]) < n:
        m = max(n, CHUNK_BYTES + 64)
        for key, base in (("pow", _R), ("inv", _RINV)):
            t = np.full(m, base, np.uint64)
            t[0] = 1
            _tables[key] = np.cumprod(t, dtype=np.uint64)
    return _tables["pow"], _tables["inv"]


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser: every input bit reaches every output bit."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def prefix_hash(values: np.ndarray) -> np.ndarray:
    """Prefix sums of values[i] * R**i; a slice's hash is (c[e] - c[s]) * R**-s."""
    c = np.zeros(len(values) + 1, np.uint64)
    np.cumsum(values * powers(len(values) + 1)[0][: len(values)], out=c[1:])
    return c


class Words:
    """Words of a run of documents that stand in one byte buffer, each followed by a separator."""

    def __init__(self, buf: np.ndarray, doc_start: np.ndarray, lower: bool = True):
        gap = _sep[buf]
        edge = np.diff(np.concatenate(([True], gap, [True])).astype(np.int8))
        self.buf, self.s, self.e = buf, np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
        self.doc = np.searchsorted(doc_start, self.s, side="right") - 1
        self.c = prefix_hash(_low[buf] if lower else buf.astype(np.uint64) + np.uint64(1))

    def span_hash(self, s: np.ndarray, e: np.ndarray) -> np.ndarray:
        return mix((self.c[e] - self.c[s]) * powers(len(self.buf) + 1)[1][s] + (e - s).astype(np.uint64))

    def hashes(self) -> np.ndarray:
        return self.span_hash(self.s, self.e)


def runs_of(texts: pa.Array):
    """Runs (first row, bytes, start of each document) of at most CHUNK_BYTES or one document; null is empty.

    One separator byte follows each document, so that no word crosses a border.
    """
    rows = [t.as_buffer() if t.is_valid else b"" for t in texts.cast(pa.large_binary())]
    at = 0
    while at < len(rows):
        end, total = at, 0
        while end < len(rows) and (end == at or total + len(rows[end]) < CHUNK_BYTES):
            total += len(rows[end]) + 1
            end += 1
        part = rows[at:end]
        sizes = np.fromiter((len(b) for b in part), np.int64, len(part))
        yield at, np.frombuffer(b"\n".join([*map(bytes, part), b""]), np.uint8), np.concatenate(([0], np.cumsum(sizes + 1)[:-1])), sizes
        at = end
