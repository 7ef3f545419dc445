"""Helpers that the training-data operators share: durable intermediates and vectorised text scanning.

Nothing outside this subpackage imports it.
"""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from py4j.java_gateway import JavaClass, JavaObject
from py4j.protocol import Py4JError
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

U64 = np.uint64
#: Bytes of text that one vectorised step handles; a longer document is a step of its own.
STEP_BYTES = 1 << 19


#: Bytes of a batch between the JVM and Python workers: rows can be long, so a limit of rows alone bounds no memory.
BATCH_BYTES = 4 << 20


def bounded_batches(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. A temporary one is made only where none is configured and all run in one process (tests)."""
    bounded_batches(spark)
    at = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not at:
        if not spark.sparkContext.master.partition("[")[0] == "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        at = getattr(spark.sparkContext, "_llm_shared", None) or f"file://{tempfile.mkdtemp(prefix='llm-')}"
        spark.sparkContext._llm_shared = at
    return at.rstrip("/")


def table_path(spark: SparkSession, name: str) -> str:
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(p)
    return path


def cut(df: DataFrame, name: str, codec: str = "zstd", clean: bool = False) -> DataFrame:
    """Writes df to the shared folder and reads it back: lineage ends here and no executor's loss can undo it.

    clean: lets the driver forget the shuffle files of the finished job at once, which frees the executors' disks, and trims its JVM.
    """
    spark = df.sparkSession
    path = table_path(spark, name)
    # small row groups: a writer holds one in memory
    writer = df.write.option("compression", codec).option("parquet.block.size", str(16 << 20))
    if codec == "zstd":
        writer = writer.option("parquet.compression.codec.zstd.level", "1")  # read once or twice, soon
    writer.parquet(path)
    if clean:
        gc.collect()  # a plan that a cycle of Python objects holds keeps its files
        spark.sparkContext._jvm.System.gc()
        trim(spark)
    return spark.read.schema(df.schema).parquet(path)


def trim(spark: SparkSession) -> None:
    """Gives native memory that the driver's JVM has freed (compilers, codecs, buffers) back to the machine: its C library keeps it otherwise."""
    jvm, array = spark.sparkContext._jvm, spark.sparkContext._gateway.new_array

    def filled(kind: JavaClass, *values: object) -> JavaObject:
        out = array(kind, len(values))
        for i, v in enumerate(values):
            out[i] = v
        return out

    with contextlib.suppress(Py4JError):  # other JVMs and C libraries have no such command
        command = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand")
        kinds = ("javax.management.ObjectName", "java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;")
        of = jvm.java.lang.Class.forName
        # by reflection: the server's own class is not open to the gateway
        invoke = of("javax.management.MBeanServer").getMethod("invoke", filled(jvm.java.lang.Class, *map(of, kinds)))
        invoke.invoke(jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer(), filled(jvm.Object, command, "systemTrimNativeHeap", array(jvm.Object, 0), array(jvm.String, 0)))


#: Hash values of keys that screen the rows which a join concerns: the most rows that such a screen broadcasts.
SCREEN_ROWS = 1 << 19


def screen_value(*keys: Column) -> Column:
    return F.pmod(F.xxhash64(*keys), F.lit(SCREEN_ROWS))


def concerned(df: DataFrame, on: list[Column], keys: DataFrame, columns: list[str], anti: bool = False) -> DataFrame:
    """Rows of df whose key may be in keys (anti: the others), told by hash values alone; df does not move.

    At most SCREEN_ROWS hash values are broadcast, whatever the size of keys. A row without a value there is not in keys.
    """
    values = F.broadcast(keys.select(screen_value(*[F.col(c) for c in columns]).alias("screen")).distinct())
    return df.join(values, screen_value(*on) == values["screen"], "left_anti" if anti else "left_semi")


def without(df: DataFrame, keys: list[Column], gone: DataFrame) -> DataFrame:
    """Rows of df whose keys are not in gone (as many columns, written already); nulls are equal. Only those that the screen tells are shuffled."""
    columns = gone.columns
    some = concerned(df, keys, gone, columns)
    same = [k.eqNullSafe(F.col(c)) for k, c in zip(keys, columns, strict=True)]
    on = same[0]
    for x in same[1:]:
        on = on & x
    return concerned(df, keys, gone, columns, anti=True).unionByName(some.join(gone, on, "left_anti"))


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Column names like these that df does not have."""
    mark = "_"
    while any(c.lower() in {f"{mark}{n}".lower() for n in names} for c in df.columns):
        mark += "_"
    return [f"{mark}{n}" for n in names]


def tidy() -> None:
    """Gives memory that a worker has freed back to the machine: workers live on between tasks."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries have no such call
        ctypes.CDLL("libc.so.6").malloc_trim(0)


# ---------------------------------------------------------------------------------------------
# Arrow text columns as flat byte buffers


class Texts:
    """A run of rows of one Arrow batch: `buf` holds their UTF-8 bytes one after another, `off` where each begins."""

    __slots__ = ("buf", "off", "lo", "hi")

    def __init__(self, buf: np.ndarray, off: np.ndarray, lo: int, hi: int):
        self.buf, self.off, self.lo, self.hi = buf, off, lo, hi

    @property
    def rows(self) -> range:
        return range(self.lo, self.hi)

    def raw(self, i: int) -> bytes:
        """Bytes of the i-th row of this run."""
        return self.buf[self.off[i] : self.off[i + 1]].tobytes()


def text_runs(column: pa.Array, limit: int = STEP_BYTES, rows: int = 1 << 20) -> Iterator[Texts]:
    """Splits a string or binary column into runs of about `limit` bytes and at most `rows` rows; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    n = len(column)
    if n == 0:
        return
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    buf = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(off, off[lo] + limit, side="right")) - 1)
        hi = min(hi, n, lo + rows)
        yield Texts(buf[off[lo] : off[hi]], off[lo : hi + 1] - off[lo], lo, hi)
        lo = hi


# ---------------------------------------------------------------------------------------------
# Rolling hashes: H(s) = sum of code(s[i]) * B^i modulo 2^64, made independent of the place by B^-start

_B = 0x9E3779B97F4A7C15 | 1
_B_INV = pow(_B, -1, 1 << 64)
_powers: dict[int, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    have = _powers.get(base)
    if have is None or len(have) < n:
        size = max(n, STEP_BYTES + (STEP_BYTES >> 1))
        have = np.full(size, base, dtype=U64)
        have[0] = 1
        have = np.multiply.accumulate(have)
        if size <= 4 * STEP_BYTES:
            _powers[base] = have
    return have[:n]


def mix(h: np.ndarray) -> np.ndarray:
    """Spreads every bit of 64-bit words over all bits (in place)."""
    h ^= h >> U64(31)
    h *= U64(0x7FB5D329728EA185)
    h ^= h >> U64(27)
    h *= U64(0x81DADEF4BC2DD44D)
    h ^= h >> U64(33)
    return h


def codes(n: int, seed: int) -> np.ndarray:
    """n fixed 64-bit codes for small integers."""
    return mix(np.arange(1, n + 1, dtype=U64) * U64(0x9E3779B97F4A7C15) + U64(seed))


BYTE_CODES = codes(256, 11)


class Rolling:
    """Prefix sums from which the hash of any stretch of a symbol sequence comes in constant time."""

    def __init__(self, symbols: np.ndarray):
        """symbols: 64-bit codes."""
        n = len(symbols)
        self.sums = np.empty(n + 1, dtype=U64)
        self.sums[0] = 0
        np.cumsum(symbols * _power(_B, n), out=self.sums[1:])
        self.inv = _power(_B_INV, n + 1)

    def at(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Mixed hashes of [start, end) pairs."""
        return mix((self.sums[end] - self.sums[start]) * self.inv[start])

    def every(self, width: int) -> np.ndarray:
        """Mixed hashes of all stretches of this width."""
        if len(self.sums) <= width:
            return np.zeros(0, U64)
        h = self.sums[width:] - self.sums[: len(self.sums) - width]
        h *= self.inv[: len(h)]
        return mix(h)


def word_bounds(t: Texts, is_word: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words in a run's buffer, and for each row the number of words before it (n rows + 1).

    is_word: 256 booleans. A word never crosses a row's border.
    """
    if not len(t.buf):
        z = np.zeros(0, np.int64)
        return z, z, np.zeros(len(t.off), np.int64)
    w = is_word[t.buf]
    begin = w.copy()
    begin[1:] &= ~w[:-1]
    edges = t.off[:-1]
    edges = edges[edges < len(t.buf)]
    begin[edges] = w[edges]
    end = w.copy()
    end[:-1] &= ~w[1:]
    last = t.off[1:] - 1
    last = last[last >= 0]
    end[last] = w[last]
    starts = np.flatnonzero(begin)
    return starts, np.flatnonzero(end) + 1, np.searchsorted(starts, t.off)


#: Codes of a byte by its place in a word, for the first places; later ones are mixed with the number of places gone by.
_PLACES = 64
_AT_PLACE = codes(_PLACES * 256, 31)


def word_codes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of words: sums over their bytes of codes that are drawn for each pair of place and byte.

    Unlike a polynomial modulo a power of two, whose value agrees for certain pairs of long words whatever the base, no pattern of
    letters favours a collision.
    """
    if not len(starts):
        return np.zeros(0, U64)
    place = np.arange(len(buf), dtype=np.int32)
    place -= np.repeat(starts.astype(np.int32), np.diff(np.append(starts, len(buf)))) if starts[0] == 0 else np.repeat(np.append(0, starts).astype(np.int32), np.diff(np.concatenate(([0], starts, [len(buf)]))))
    far = np.flatnonzero(place >= _PLACES)
    turns = (place[far] >> 6).astype(U64)
    place &= _PLACES - 1
    place <<= 8
    place |= buf
    terms = _AT_PLACE[place]
    if len(far):
        terms[far] = mix(terms[far] ^ (turns * U64(0x9E3779B97F4A7C15)))
    sums = np.zeros(len(buf) + 1, U64)
    np.cumsum(terms, out=sums[1:])
    return mix(sums[ends] - sums[starts])


def spaces_excluded() -> np.ndarray:
    """Bytes of words that white space parts: all but 0x20 and 0x09 to 0x0D."""
    w = np.ones(256, bool)
    w[[0x20, *range(0x09, 0x0E)]] = False
    return w


SPACED_WORDS = spaces_excluded()


def per_row(lengths: np.ndarray, values: np.ndarray) -> np.ndarray:
    return np.repeat(values, lengths)
