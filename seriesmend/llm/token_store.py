"""Content-addressed store of token id streams.

Encoding.  Texts are encoded with a public tokenizer file (a parameter); every document gets
the end id.  Words are encoded once per batch: the tokenizer drops white space and its rules
never look across it, so a text's ids are its words' ids in a row.  Plain words go through the
tokenizer's model, all others through the tokenizer as a whole.

Chunks.  A rolling hash over the last 16 ids cuts each document's stream at content-defined
places (about `average` ids apart, within bounds), so shared passages give shared chunks.

File format (Parquet tables under one folder):
  chunks    hash (first 16 bytes of the SHA-256 of the payload), n, payload: ids as
            little-endian unsigned integers of `width` bytes; each distinct chunk once
  recipes   doc_id, copy, start, seq, n, hash in ascending doc_id and seq: the documents
  manifest  two Merkle trees, level by level, by hash prefix: over the chunk hashes and over
            one hash per document's recipe; the root over both seals the store
One shuffle, keyed by chunk hash, carries payloads; a chunk met again in the same task sends
its hash only.  References carry no payload and are dealt by chunk and document, so a chunk
that many documents share gathers nowhere.

Reading.  `verify` recomputes both trees from the files and compares them with the manifest.
`read_back` does so first, then scans the chunks, checks each payload against its address, and
combines per-chunk CRCs into per-document CRCs with the recipes (a CRC of a concatenation is
a sum over its parts), so payloads are not shuffled again.  `restore` rebuilds whole streams.

Defined cases.  Null texts count as empty: a document of one chunk, the end id.  Repeated rows
are separate documents in the order of a hash of the text (equal rows share their chunks).
A null doc_id comes first.  Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import itertools
import json
import uuid
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import bpe
from .common import give_back, lean, mix64, n_partitions, shared_dir, split_words

END_ID = 1
_WINDOW = 16
_POLY = 0xEDB88320
#: Words of Latin-1 letters and signs; others go through the tokenizer as a whole.
PLAIN = r"^[!-;=-~¡-¬®-ÿ]+$"


class WordEncoder:
    """Encodes distinct words, each on its own, with a tokenizers file."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        spec = json.load(open(path, encoding="utf-8"))
        split = spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]
        import regex

        # Words are split in one go, joined by blanks that stand as pieces of their own.
        self.split = regex.compile(f" |{split}")
        self.model = self.whole.model
        # Byte-level alphabet: printable bytes stand for themselves, the rest follow from 256 on.
        keep = {*range(33, 127), *range(161, 173), *range(174, 256)}
        self.alphabet = {b: chr(256 + i) for i, b in enumerate(b for b in range(256) if b not in keep)}
        self.normal = self.whole.normalizer.normalize_str
        # Plain words are composed and hold no white space, so of these steps only lower case tells.
        steps = [n for n in spec["normalizer"].get("normalizers", []) if n["type"] != "NFC" and n.get("pattern") != {"Regex": r"\s+"}]
        lower = [n["type"] for n in steps] == ["Lowercase"]
        if lower:
            self.normal = str.lower
        letters = [chr(b) if b in keep else self.alphabet[b] for b in range(256)]
        self.merges = bpe.Merges.of(spec, letters)
        self.latin = lower and split == bpe.SPLIT
        self.known: dict[str, list[int]] = {}

    def piece(self, piece: str) -> list[int]:
        got = self.known.get(piece)
        if got is None:
            text = piece if piece.isascii() else piece.encode().decode("latin-1").translate(self.alphabet)
            got = [t.id for t in self.model.tokenize(text)]
            if len(self.known) > 60_000:
                self.known.clear()
            self.known[piece] = got
        return got

    def pieces(self, pieces: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The ids of distinct pieces (large binary) in a row, and the number of ids of each."""
        data, off = bpe.raw(pieces)
        size = np.diff(off)
        short = (size > 0) & (size <= bpe.LONGEST) & (self.merges is not None)
        rest = [self.piece(pieces[i].as_py().decode()) for i in np.flatnonzero(~short).tolist()]
        if not rest:
            return self.merges(data, off)
        some = pieces.filter(pa.array(short))
        ids, n = self.merges(*bpe.raw(some)) if len(some) else (np.zeros(0, np.uint32), np.zeros(0, np.int64))
        return interlace(short, ids, n, np.fromiter(itertools.chain.from_iterable(rest), np.uint32), np.fromiter(map(len, rest), np.int64, len(rest)))

    def plain(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """As a call, for plain words."""
        quoted = pc.match_substring(words, "'").to_numpy(zero_copy_only=False) if self.latin else np.ones(len(words), bool)
        if self.latin and not quoted.any():
            pieces, word = bpe.latin_pieces(words)
        elif quoted.all():
            found = self.split.findall(self.normal(" ".join(words.to_pylist())))
            pieces = pa.array(found, pa.large_string())
            blank = pc.equal(pieces, " ").to_numpy(zero_copy_only=False)
            pieces, word = pieces.filter(pa.array(~blank)).cast(pa.large_binary()), np.cumsum(blank)[~blank]
        else:
            return interlace(quoted, *self.plain(words.filter(pa.array(quoted))), *self.plain(words.filter(pa.array(~quoted))))
        coded = pieces.dictionary_encode()
        codes = coded.indices.to_numpy()
        flat, n = self.pieces(coded.dictionary)
        return gather(flat, n, codes), np.bincount(word, n[codes], len(words)).astype(np.int64)

    def __call__(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all words in a row, and the number of ids of each word."""
        if not len(words):
            return np.zeros(0, np.uint32), np.zeros(0, np.int64)
        simple = pc.match_substring_regex(words, PLAIN).to_numpy(zero_copy_only=False)
        odd = [self.whole.encode(w, add_special_tokens=False).ids for w in words.filter(pa.array(~simple)).to_pylist()]
        some = words if simple.all() else words.filter(pa.array(simple))
        ids, size = self.plain(some) if len(some) else (np.zeros(0, np.uint32), np.zeros(0, np.int64))
        return interlace(simple, ids, size, np.fromiter(itertools.chain.from_iterable(odd), np.uint32), np.fromiter(map(len, odd), np.int64, len(odd)))


def interlace(mine: np.ndarray, a: np.ndarray, n_a: np.ndarray, b: np.ndarray, n_b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two rows of lists (laid end to end, with their sizes) as one: a's where `mine`, b's elsewhere."""
    if mine.all():
        return a, n_a
    size = np.zeros(len(mine), np.int64)
    size[mine], size[~mine] = n_a, n_b
    out, own = np.zeros(int(size.sum()), np.uint32), np.repeat(mine, size)
    out[own], out[~own] = a, b
    return out, size


def gather(flat: np.ndarray, size: np.ndarray, codes: np.ndarray) -> np.ndarray:
    """Lists of `size` entries, laid end to end in flat, in the order of codes."""
    n = size[codes]
    return flat[np.repeat((np.cumsum(size) - size)[codes] - (np.cumsum(n) - n), n) + np.arange(n.sum())]


def vocabulary_size(path: str) -> int:
    """Tokens of a tokenizer file, added ones included."""
    with open(path, encoding="utf-8") as file:
        spec = json.load(file)
    vocab = spec["model"]["vocab"]
    return len({*(vocab if isinstance(vocab, dict) else (v[0] for v in vocab)), *(a["content"] for a in spec.get("added_tokens") or [])})


def id_width(path: str) -> int:
    """Bytes that every id of a tokenizer file fits in (2 or 4).

    Asked by the driver, which holds no encoder for it."""
    size = vocabulary_size(path)
    give_back()
    return 2 if size <= 1 << 16 else 4


_encoders: dict[str, WordEncoder] = {}


def encoder(path: str) -> WordEncoder:
    """One encoder per worker process."""
    if path not in _encoders:
        _encoders[path] = WordEncoder(path)
    return _encoders[path]


def encode_texts(texts, path: str, slices: int = 256):
    """Yields (first text, offsets, ids) for slices of the batch; ids hold the end ids."""
    off, codes, vocab = split_words(texts)
    flat, size = encoder(path)(vocab)
    for k in range(0, len(off) - 1, slices):
        hi = min(k + slices, len(off) - 1)
        c = codes[off[k] : off[hi]]
        ids, done = gather(flat, size, c), np.cumsum(size[c])
        ends = np.concatenate([[0], done])[off[k + 1 : hi + 1] - off[k]]
        out = np.insert(ids, ends, END_ID)
        yield k, np.concatenate([[0], ends + np.arange(1, hi - k + 1)]), out


def rolling_marks(ids: np.ndarray, average: int) -> np.ndarray:
    """Places of a stream, ascending, at which the hash of the last 16 ids asks for a cut.

    The first 15 places of the stream have shorter windows."""
    with np.errstate(over="ignore"):
        g = mix64(ids.astype(np.uint64) + np.uint64(1))
        h = g.copy()
        for j in range(1, min(_WINDOW, len(ids))):
            h[j:] += g[:-j] << np.uint64(j)
    return np.flatnonzero((h >> np.uint64(40)) % np.uint64(average) == 0) + 1


def chunk_ends(n: int, marks: list[int], least: int, most: int) -> list[int]:
    """Ends of the chunks of a stream of n ids with marks inside it."""
    out, last = [], 0
    for m in [*marks, n]:
        while m - last > most:
            last += most
            out.append(last)
        if m - last >= least or m == n:
            if m > last:
                out.append(m)
                last = m
    return out


def cut_points(ids: np.ndarray, average: int, least: int, most: int) -> list[int]:
    """Ends of the content-defined chunks of one stream."""
    return chunk_ends(len(ids), rolling_marks(ids, average).tolist(), least, most)


def _chunker(path: str, width: int, average: int, least: int, most: int):
    kind = np.dtype(f"<u{width}")
    names = ["hash", "payload", "n", "doc_id", "copy", "seq", "after", "n_doc"]

    @lean
    def run(batches):
        sent: set[bytes] = set()
        for batch in batches:
            for first, off, ids in encode_texts(batch.column(2), path):
                rows: list[list] = [[] for _ in names]
                # One rolling hash over the documents of the slice: a chunk has 16 ids at least,
                # so no window that decides a cut reaches over a document's start.
                marks = rolling_marks(ids, average)
                span = np.searchsorted(marks, off, side="right")
                if len(ids) and int(ids.max()) >> (8 * width):
                    raise ValueError(f"id {ids.max()} does not fit in {width} bytes")
                payloads, keys, copies = ids.astype(kind), batch.column(0).slice(first, len(off) - 1).to_pylist(), batch.column(1).slice(first, len(off) - 1).to_pylist()
                for i, (a, b) in enumerate(zip(off[:-1].tolist(), off[1:].tolist(), strict=True)):
                    last = 0
                    for seq, end in enumerate(chunk_ends(b - a, (marks[span[i] : span[i + 1]] - a).tolist(), least, most)):
                        payload = payloads[a + last : a + end].tobytes()
                        h = hashlib.sha256(payload).digest()[:16]
                        new = h not in sent
                        if new:
                            if len(sent) > 1_000_000:
                                sent.clear()
                            sent.add(h)
                        for col, v in zip(rows, (h, payload if new else None, end - last, keys[i], copies[i], seq, b - a - end, b - a), strict=True):
                            col.append(v)
                        last = end
                types = (pa.binary(), pa.binary(), *[pa.int64()] * 6)
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, types, strict=True)], names=names)

    return run, "hash binary, payload binary, n long, doc_id long, copy long, seq long, after long, n_doc long"


@lean
def _keep_once(batches):
    """Within a partition (all rows of a hash with a payload are here): the payload at its first
    appearance as a row of kind chunk, and every reference as a row of kind ref."""
    seen: set[bytes] = set()
    for batch in batches:
        cols = [batch.column(i) for i in range(batch.num_columns)]
        new = []
        for h, has in zip(cols[0].to_pylist(), cols[1].is_valid().to_pylist(), strict=True):
            new.append(has and h not in seen)
            if new[-1]:
                seen.add(h)
        pick = pa.array(new)
        chunk = [cols[0].filter(pick), cols[1].filter(pick), cols[2].filter(pick)]
        k, m = len(chunk[0]), batch.num_rows
        null = lambda t, n: pa.nulls(n, t)
        yield pa.RecordBatch.from_arrays([*chunk, *[null(pa.int64(), k)] * 5, pa.array(["chunk"] * k)], names=[*batch.schema.names, "kind"])
        yield pa.RecordBatch.from_arrays([cols[0], null(pa.binary(), m), *cols[2:], pa.array(["ref"] * m)], names=[*batch.schema.names, "kind"])


def write_store(docs: DataFrame, tokenizer: str, folder: str | None = None, width: int | None = None, average: int = 256, least: int = 32, most: int = 1024) -> str:
    """Encode docs and write the store; returns its folder."""
    spark = docs.sparkSession
    folder = folder or f"{shared_dir(spark)}/seriesmend/store-{uuid.uuid4().hex}"
    if least < _WINDOW:
        raise ValueError(f"a chunk holds {_WINDOW} ids at least")
    width = width or id_width(tokenizer)
    run, kind = _chunker(tokenizer, width, average, least, most)
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.xxhash64(F.col("text").cast("string")), F.lit(0)).alias("copy"), F.col("text").cast("string").alias("text"))
    # All payloads of a hash meet in one task; references without one are spread.
    spread = F.when(F.col("payload").isNull(), F.pmod(F.xxhash64("doc_id", "copy", "seq"), F.lit(1 << 20)) + 1).otherwise(F.lit(0))
    dealt = slim.mapInArrow(run, kind).repartition(n_partitions(spark), "hash", spread)
    dealt.mapInArrow(_keep_once, f"{kind}, kind string").write.partitionBy("kind").parquet(f"{folder}/parts")
    _write_recipes(spark.read.schema(f"{kind}, kind string").parquet(f"{folder}/parts").where("kind = 'ref'").drop("payload", "kind"), folder)
    for tree in TREES:
        _write_manifest(_leaves(spark, folder, tree), folder, tree)
    return folder


TREES = ("chunks", "recipes")


def _leaves(spark: SparkSession, folder: str, tree: str) -> DataFrame:
    """The hashes under a tree: the chunks' addresses, or one for each document's recipe."""
    if tree == "chunks":
        return chunks(spark, folder).select(F.hex("hash").alias("leaf"))
    parts = F.sort_array(F.collect_list(F.struct("seq", "n", F.hex("hash").alias("h"))))
    told = recipes(spark, folder).groupBy("doc_id", "copy", "nth", "start").agg(parts.alias("c"))
    return told.select(F.upper(F.sha2(F.concat_ws("|", F.coalesce(F.col("doc_id").cast("string"), F.lit("-")), "start", F.transform("c", lambda x: F.concat_ws(":", x["seq"], x["n"], x["h"]))), 256)).alias("leaf"))


def chunks(spark: SparkSession, folder: str) -> DataFrame:
    return spark.read.schema("hash binary, payload binary, n long, kind string").parquet(f"{folder}/parts").where("kind = 'chunk'").drop("kind")


def _write_recipes(refs: DataFrame, folder: str) -> None:
    """References in ascending document order, with where each document starts in the stream."""
    spark = refs.sparkSession
    # Equal rows (same id and text) have equal references; count them apart.
    alike = refs.groupBy("doc_id", "copy", "seq", "hash", "n", "after", "n_doc").agg(F.count("*").alias("times"))
    rows = alike.withColumn("nth", F.explode(F.expr("sequence(1L, times)"))).drop("times")
    heads = rows.where("seq = 0").select("doc_id", "copy", "nth", "n_doc").repartitionByRange(n_partitions(spark), F.col("doc_id").asc_nulls_first(), "copy", "nth").withColumn("part", F.spark_partition_id())
    heads.write.parquet(f"{folder}/heads")
    heads = spark.read.schema("doc_id long, copy long, nth long, n_doc long, part int").parquet(f"{folder}/heads")
    sums = sorted(map(tuple, heads.groupBy("part").agg(F.sum("n_doc")).collect()))  # a row per partition
    base, total = {}, 0
    for part, n in sums:
        base[part] = total
        total += n
    bases = spark.createDataFrame(list(base.items()) or [(0, 0)], "part int, base long")
    order = Window.partitionBy("part").orderBy(F.col("doc_id").asc_nulls_first(), "copy", "nth")
    starts = heads.join(F.broadcast(bases), "part").withColumn("start", F.col("base") + F.sum("n_doc").over(order) - F.col("n_doc")).select("doc_id", "copy", "nth", "start")
    on = F.expr("r.doc_id <=> s.doc_id AND r.copy = s.copy AND r.nth = s.nth")
    full = rows.alias("r").join(starts.alias("s"), on).select("r.doc_id", "r.copy", "r.nth", "s.start", "r.seq", "r.n", "r.after", "r.hash")
    full.repartitionByRange(n_partitions(spark), F.col("start"), F.col("seq")).sortWithinPartitions("start", "seq").write.parquet(f"{folder}/recipes")


def recipes(spark: SparkSession, folder: str) -> DataFrame:
    return spark.read.schema("doc_id long, copy long, nth long, start long, seq long, n long, after long, hash binary").parquet(f"{folder}/recipes")


def _merkle_nodes(below: DataFrame, d: int) -> DataFrame:
    """Nodes of d-digit prefixes: the SHA-256 of their children's, in hash order."""
    grouped = below.groupBy(F.substring("prefix", 1, d).alias("up")).agg(F.sort_array(F.collect_list(F.struct("prefix", "node"))).alias("c"))
    return grouped.select(F.col("up").alias("prefix"), F.sha2(F.expr("array_join(transform(c, x -> x.node), '')"), 256).alias("node"))


def _write_manifest(leaves: DataFrame, folder: str, tree: str) -> None:
    """Bottom-up, a hex digit of prefix less per level; the leaf level has about a node per
    eight leaves, so no node gathers more than a few dozen children."""
    spark = leaves.sparkSession
    depth, n = 0, leaves.count() // 8
    while 16**depth < n:
        depth += 1
    level = leaves.select(F.col("leaf").alias("prefix"), F.col("leaf").alias("node"))
    for d in range(depth, -1, -1):
        _merkle_nodes(level, d).write.parquet(f"{folder}/manifest/{tree}/level={d}")
        level = _level(spark, folder, tree).where(f"level = {d}")


def _level(spark: SparkSession, folder: str, tree: str) -> DataFrame:
    return spark.read.schema("prefix string, node string, level int").parquet(f"{folder}/manifest/{tree}")


def merkle_root(spark: SparkSession, folder: str) -> str | None:
    """The hash that seals chunks and recipes; None for an empty store."""
    tops = [_level(spark, folder, tree).where("level = 0").first() for tree in TREES]
    if None in tops:
        return None
    return hashlib.sha256("".join(t["node"] for t in tops).encode()).hexdigest()


def verify(spark: SparkSession, folder: str) -> None:
    """Recompute every node of both trees from what it covers; raise where one differs."""
    for tree in TREES:
        kept = _level(spark, folder, tree)
        depth = kept.agg(F.max("level")).first()[0]
        if depth is None:
            if not _leaves(spark, folder, tree).isEmpty():
                raise ValueError(f"the manifest of {tree} is missing")
            continue
        for d in range(depth, -1, -1):
            below = _leaves(spark, folder, tree).select(F.col("leaf").alias("prefix"), F.col("leaf").alias("node")) if d == depth else kept.where(f"level = {d + 1}")
            mine, own = _merkle_nodes(below, d).alias("m"), kept.where(f"level = {d}").alias("k")
            if not mine.join(own, F.expr("m.prefix = k.prefix AND m.node = k.node"), "full").where("m.node IS NULL OR k.node IS NULL").isEmpty():
                raise ValueError(f"the {tree} of the store do not match their manifest")


def _times(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Product of polynomials modulo the CRC polynomial (bit-reversed representation)."""
    a, b, p = a.astype(np.uint64), b.astype(np.uint64), np.zeros(max(len(a), len(b)) if len(a) and len(b) else 0, np.uint64)
    one = np.uint64(1)
    for i in range(31, -1, -1):
        p ^= np.where((a >> np.uint64(i)) & one, b, np.uint64(0))
        b = np.where(b & one, (b >> one) ^ np.uint64(_POLY), b >> one)
    return p


def _shift(n: np.ndarray) -> np.ndarray:
    """x ** (8 * n) modulo the CRC polynomial, for arrays of byte counts."""
    out, base, n = np.full(len(n), 1 << 31, np.uint64), np.full(1, 1 << 23, np.uint64), n.astype(np.uint64)
    while n.any():
        odd = np.flatnonzero(n & np.uint64(1))
        out[odd] = _times(base, out[odd])
        base = _times(base, base)
        n = n >> np.uint64(1)
    return out


def read_back(spark: SparkSession, folder: str, width: int = 2) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, from the written files.

    Raises if the files do not match the manifest, a payload its address, or a reference has
    no chunk."""
    verify(spark, folder)

    @lean
    def checked(batches):
        for batch in batches:
            crc = []
            for h, payload in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if hashlib.sha256(payload).digest()[:16] != h:
                    raise ValueError(f"chunk {h.hex()} does not match its address")
                crc.append(zlib.crc32(np.frombuffer(payload, f"<u{width}").astype("<u4").tobytes()))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(crc, pa.int64())], names=["hash", "crc"])

    @lean
    def part(batches):
        for batch in batches:
            t = pa.Table.from_batches([batch]).to_pandas()
            if t["crc"].isna().any():
                raise ValueError("a recipe names a chunk that is not in the store")
            moved = _times(_shift(4 * t["after"].to_numpy()), t["crc"].to_numpy().astype(np.int64)) if len(t) else np.zeros(0)
            yield pa.RecordBatch.from_arrays([*[batch.column(i) for i in range(5)], pa.array(moved.astype(np.int64))], names=["doc_id", "copy", "nth", "start", "n", "crc"])

    sums = chunks(spark, folder).select("hash", "payload").mapInArrow(checked, "hash binary, crc long")
    refs = recipes(spark, folder).join(sums, "hash", "left").select("doc_id", "copy", "nth", "start", "n", "crc", "after")
    parts = refs.mapInArrow(part, "doc_id long, copy long, nth long, start long, n long, crc long")
    return parts.groupBy("doc_id", "start").agg(F.sum("n").alias("n_tokens"), F.bit_xor("crc").alias("ids_crc32"))


def restore(spark: SparkSession, folder: str, width: int = 2) -> DataFrame:
    """doc_id, start, ids (array<long>): whole streams from recipes and chunks."""
    joined = recipes(spark, folder).join(chunks(spark, folder).select("hash", "payload"), "hash")
    whole = joined.groupBy("doc_id", "start").agg(F.sort_array(F.collect_list(F.struct("seq", "payload"))).alias("c"))

    @lean
    def run(batches):
        for batch in batches:
            out = [np.frombuffer(b"".join(x["payload"] for x in row), f"<u{width}").astype(np.int64) for row in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out, pa.list_(pa.int64()))], names=["doc_id", "start", "ids"])

    return whole.mapInArrow(run, "doc_id long, start long, ids array<long>")
