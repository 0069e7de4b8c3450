"""Helpers shared by the training-data operators."""

from __future__ import annotations

import gc
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of the word rules: the space and the control characters tab to carriage return.
WORD_BREAK = r"[\x20\x09-\x0D]+"


def pick(df: DataFrame, *names: str, **renamed: str) -> DataFrame:
    """Only the named columns, found by exact spelling before any spelling, so that extra columns
    whose names differ by case alone, or are repeated, cannot make the reference ambiguous.

    ``pick(df, "doc_id", body="text")`` gives ``doc_id`` and ``body``.
    """
    wanted = {n: n for n in names} | renamed
    have = df.columns
    exact = {c: i for i, c in reversed(list(enumerate(have)))}
    loose = {c.lower(): i for i, c in reversed(list(enumerate(have)))}
    plain = df.toDF(*[f"_{i}" for i in range(len(have))])
    place = {out: exact.get(src, loose.get(src.lower())) for out, src in wanted.items()}
    if missing := [wanted[out] for out, i in place.items() if i is None]:
        raise ValueError(f"columns not found: {missing}")
    return plain.select(*[F.col(f"_{i}").alias(out) for out, i in place.items()])


def settle(df: DataFrame) -> DataFrame:
    """Compute once and cut the lineage: a reliable checkpoint in the shared folder of the session.

    A folder of our own is set only where the session names none (local tests).
    """
    checkpoint_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def release(spark: SparkSession) -> None:
    """Lets Spark's cleaner remove shuffle and checkpoint files of tables that nothing refers to any more.

    The cleaner acts when the driver's JVM collects garbage, which a driver with little to do may put off for long.
    """
    gc.collect()
    spark.sparkContext._jvm.System.gc()


#: Folders that ``store`` has written and nobody has removed yet.
STORED: list[str] = []


def store(df: DataFrame) -> tuple[DataFrame, str]:
    """As ``settle``, but compressed columns in the shared folder; the caller removes the folder by ``forget`` when it has served,
    and ``corpus_pipeline.run`` those of a stage once its output is written."""
    path = f"{checkpoint_folder(df.sparkSession)}/stored-{uuid.uuid4().hex}"
    df.write.parquet(path)
    STORED.append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), path


def forget(spark: SparkSession, *paths: str) -> None:
    jvm = spark.sparkContext._jvm
    for path in paths:
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
        if path in STORED:
            STORED.remove(path)


def bitmap(spots: DataFrame, bits: int) -> np.ndarray:
    """A bitmap of the values of ``spots(spot)``, numbers from 0 to ``bits - 1``: bits / 8 bytes on the driver whatever the rows."""
    at = spots.select((F.col("spot") + 1).alias("spot"))  # Spark numbers a bitmap's places from 1
    rows = at.groupBy(F.bitmap_bucket_number("spot").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("spot")).alias("bits")).collect()
    have = np.zeros(bits // 8, np.uint8)
    for r in rows:
        lo = (r["bucket"] - 1) * 4096
        have[lo : lo + 4096] |= np.frombuffer(bytes(r["bits"]), np.uint8)
    return have


def wanted_texts(texts: DataFrame, keys: DataFrame, bits: int = 1 << 24) -> DataFrame:
    """(key, text), once each, for the wanted keys.

    A bitmap of fixed size (2 MB) of the keys' hashes thins the texts, and each task gives a key once, before they are shuffled; the join is exact.
    """
    spot = F.pmod(F.xxhash64("key"), F.lit(bits))
    shared = texts.sparkSession.sparkContext.broadcast(bitmap(keys.select(spot.alias("spot")), bits))

    def run(batches):
        have = shared.value
        for batch in batches:
            s = np.asarray(batch.column(2)).astype(np.int64)
            on = (have[s >> 3] >> (s & 7).astype(np.uint8)) & 1
            yield batch.select(["key", "text"]).filter(pa.array(on.astype(bool)))

    base = texts.select("key", "text", spot.alias("spot"))
    thin = base.mapInArrow(run, base.drop("spot").schema)
    return thin.groupBy("key").agg(F.first("text").alias("text")).join(keys, "key", "left_semi")


def by_bitmap(df: DataFrame, key: str, keys: DataFrame, bits: int = 1 << 24) -> tuple[DataFrame, DataFrame]:
    """The rows whose ``key`` may be among ``keys`` (all that are, and those that share their place in a bitmap of fixed size), and those whose key surely is not."""
    spot = F.pmod(F.xxhash64(key), F.lit(bits))
    shared = df.sparkSession.sparkContext.broadcast(bitmap(keys.select(spot.alias("spot")), bits))
    base, names = df.withColumn("_spot", spot), df.columns

    def side(wanted: bool) -> DataFrame:
        def run(batches):
            have = shared.value
            for batch in batches:
                s = np.asarray(batch.column(batch.num_columns - 1)).astype(np.int64)
                on = (have[s >> 3] >> (s & 7).astype(np.uint8)) & 1
                yield batch.select(names).filter(pa.array((on == 1) == wanted))

        return base.mapInArrow(run, df.schema)

    return side(True), side(False)


def checkpoint_folder(spark: SparkSession) -> str:
    """The shared folder of the session. A folder on this machine is made only where Spark itself runs on this machine alone."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        place = spark.conf.get("spark.checkpoint.dir", None)
        if not place and not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(place or tempfile.mkdtemp(prefix="blockfill-"))
    return sc.getCheckpointDir()


def slices(column: pa.Array, most_bytes: int = 1 << 18, most_rows: int = 512):
    """(start, stop) row ranges of a string array that hold about ``most_bytes`` each, one row at least."""
    ends = np.frombuffer(column.buffers()[1], dtype=np.int32 if pa.types.is_string(column.type) else np.int64)
    ends = ends[column.offset : column.offset + len(column) + 1].astype(np.int64)
    at = 0
    while at < len(column):
        to = int(np.searchsorted(ends, ends[at] + most_bytes, side="right")) - 1
        to = min(max(to, at + 1), at + most_rows, len(column))
        yield at, to
        at = to


def flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a string array one after another, and the offsets of its rows (null: empty)."""
    wide = not pa.types.is_string(column.type)
    _, ends, data = column.buffers()
    ends = np.frombuffer(ends, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    body = np.frombuffer(data, dtype=np.uint8)[ends[0] : ends[-1]] if data is not None else np.zeros(0, np.uint8)
    ends = ends - ends[0]
    if column.null_count and np.any(np.diff(ends)[np.asarray(column.is_null())]):
        keep = np.repeat(~np.asarray(column.is_null()), np.diff(ends))
        sizes = np.where(np.asarray(column.is_null()), 0, np.diff(ends))
        body, ends = body[keep], np.concatenate([[0], np.cumsum(sizes)])
    return body, ends


_POWERS: dict[str, np.ndarray] = {}
_ODD = 0x9E3779B97F4A7C15 | 1


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The powers of an odd base and of its inverse modulo 2**64."""
    have = _POWERS.get("up")
    if have is None or len(have) < n:
        size = max(n, 1 << 16)
        for name, base in (("up", _ODD), ("down", pow(_ODD, -1, 1 << 64))):
            steps = np.full(size, base, dtype=np.uint64)
            steps[0] = 1
            _POWERS[name] = np.multiply.accumulate(steps)
    return _POWERS["up"][:n], _POWERS["down"][:n]


def mix(x: np.ndarray, seed: int = 0) -> np.ndarray:
    """Scatters 64-bit values (a finalizer of xor-shifts and multiplications)."""
    x = x + np.uint64((0x9E3779B97F4A7C15 * (seed + 1)) & 0xFFFFFFFFFFFFFFFF)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def words(body: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words of the rows of ``flat``: a 64-bit hash, start byte and end byte of each, and row offsets into them."""
    breaks = (body == 32) | ((body >= 9) & (body <= 13))
    inside = ~breaks
    first = inside.copy()
    first[1:] &= breaks[:-1]
    rows = ends[:-1][ends[:-1] < len(body)]
    first[rows] = inside[rows]
    last = inside.copy()
    last[:-1] &= breaks[1:]
    stops = ends[1:][ends[1:] > 0] - 1
    last[stops] = inside[stops]
    start, stop = np.flatnonzero(first), np.flatnonzero(last) + 1
    if len(start) == 0:
        return np.zeros(0, np.uint64), start, stop, np.zeros(len(ends), np.int64)
    up, down = _powers(len(body))
    total = np.zeros(len(body) + 1, np.uint64)
    np.cumsum((body.astype(np.uint64) + np.uint64(1)) * up, out=total[1:])
    code = mix((total[stop] - total[start]) * down[start] + (stop - start).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))
    return code, start, stop, np.searchsorted(start, ends)


def shingles(code: np.ndarray, width: int) -> np.ndarray:
    """The hash of each ``width`` words in a row, by the place of the first (rows are not told apart here)."""
    n = len(code) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for k in range(width):
        out = out * np.uint64(0x9FB21C651E98DF25) + code[k : k + n]
    return mix(out)
