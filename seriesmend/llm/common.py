"""Shared plumbing: table access, scratch tables in the cluster's shared folder, word hashing."""

from __future__ import annotations

import ctypes
import functools
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.scratch import shared_dir

#: A word is a run without these characters; all operators share the definition.
WORD_RE = r"[^\x20\x09-\x0D]+"
_MULT = np.uint64(0x9E3779B97F4A7C15)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def stash(df: DataFrame, label: str, partition_by: str | None = None, codec: str = "snappy") -> DataFrame:
    """Cut the lineage: write df as Parquet into the shared folder and read it back.

    Executors may be lost at any time afterwards; the files stay.  They live as long as
    checkpoints do there (the cluster's retention), like those of DataFrame.checkpoint()."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/seriesmend/{label}-{uuid.uuid4().hex}"
    writer = df.write.mode("overwrite").option("compression", codec)
    if partition_by:
        writer.partitionBy(partition_by).parquet(path)
    else:
        writer.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stashed_at = path
    return out


def discard(df: DataFrame) -> None:
    """Delete the files of a stash that no later step reads."""
    jvm = df.sparkSession._jvm
    path = jvm.org.apache.hadoop.fs.Path(df._stashed_at)
    path.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(path, True)


def _trim_function():
    """glibc's malloc_trim, where there is one."""
    try:
        return ctypes.CDLL("libc.so.6").malloc_trim
    except (OSError, AttributeError):
        return lambda _: 0


def give_back() -> None:
    """Return freed memory to the system, where the driver is done with a large piece of work."""
    pa.default_memory_pool().release_unused()
    _trim_function()(0)


def lean(run):
    """A batch function whose worker gives freed memory back after every batch.

    Workers serve many tasks, and an executor holds as many of them as cores."""

    @functools.wraps(run)
    def trimmed(batches):
        give_back = _trim_function()
        for out in run(batches):
            yield out
            pa.default_memory_pool().release_unused()
            give_back(0)

    return trimmed


def sliced(batches, rows: int):
    """Batches of at most `rows` rows."""
    for batch in batches:
        for k in range(0, batch.num_rows, rows):
            yield batch.slice(k, rows)


def n_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def mix64(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (xor-shift and multiply), element by element."""
    x = np.asarray(x, np.uint64)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_BYTE_CODES = mix64(np.arange(1, 257, dtype=np.uint64) * _MULT)


def hash_strings(values: pa.Array) -> np.ndarray:
    """Polynomial hash over the bytes of each string, 64 bits, the same on every machine."""
    values = values.cast(pa.large_binary())
    if len(values) == 0:
        return np.zeros(0, np.uint64)
    off = np.frombuffer(values.buffers()[1], np.int64)[values.offset : values.offset + len(values) + 1]
    data = np.frombuffer(values.buffers()[2] or b"", np.uint8)[off[0] : off[-1]]
    off = off - off[0]
    size = np.diff(off)
    with np.errstate(over="ignore"):
        power = np.ones(int(size.max()) + 1, np.uint64)
        np.multiply.accumulate(np.full(len(power) - 1, _MULT | np.uint64(1), np.uint64), out=power[1:])
        pos = np.arange(len(data), dtype=np.int64) - np.repeat(off[:-1], size)
        terms = _BYTE_CODES[data] * power[pos]
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(terms, dtype=np.uint64)])
        return mix64((total[off[1:]] - total[off[:-1]]) + size.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def split_words(texts, lower: bool = False, strip: str = "", fold: bool = False) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """Words of every text: offsets (one more than texts), a code per word, the distinct words.

    Null texts have no words.  lower: A-Z only; fold: lower case of all letters.  strip: characters cut from both ends of a word before coding
    (words that vanish are dropped)."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    if texts.offset:  # string kernels misread sliced arrays in some Arrow releases
        texts = texts.take(pa.array(np.arange(len(texts))))
    texts = pc.fill_null(texts.cast(pa.large_string()), "")
    if lower:
        texts = pc.ascii_lower(texts)
    lists = pc.ascii_split_whitespace(pc.ascii_trim_whitespace(texts))
    off = lists.offsets.to_numpy().astype(np.int64)
    flat = lists.flatten()
    off = off - off[0]
    coded = flat.dictionary_encode()
    codes, vocab = coded.indices.to_numpy().astype(np.int64), coded.dictionary.cast(pa.large_string())
    if strip or fold:
        again = pc.utf8_lower(vocab) if fold else vocab
        again = (pc.utf8_trim(again, characters=strip) if strip else again).dictionary_encode()
        codes, vocab = again.indices.to_numpy().astype(np.int64)[codes], again.dictionary
    blank = pc.index(vocab, pa.scalar("", vocab.type)).as_py() if len(vocab) else -1
    if blank >= 0:
        keep = codes != blank
        off = np.concatenate([[0], np.cumsum(keep)])[off]
        codes = codes[keep]
    return off.astype(np.int64), codes, vocab


def sample_ids(ids: DataFrame, limit: int) -> DataFrame:
    """At most `limit` rows of ids (column doc_id), chosen by hash: a bounded sample for fitting.

    Only hash and id travel (a top-k per task)."""
    return ids.select("doc_id").where("doc_id IS NOT NULL").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(limit)
