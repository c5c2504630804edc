"""Content-addressed store of token ids.

Each document's ids are cut where a rolling hash of the last ids is low, so equal passages give equal
chunks wherever they stand. Chunks are addressed by the SHA-256 of their bytes and stored once; a document is a recipe
of chunk addresses. Recipes lie in ascending order of document id, in blocks whose hashes form a Merkle manifest.

Format, in a folder: ``objects`` (of kind chunk: hash, n, payload of little-endian unsigned 16- or 32-bit ids), ``recipes``
(block, place, doc_id, n_tokens, hashes, lengths) and ``manifest`` (level, node, hash). All are Parquet, written by
Spark's own committer, so a lost executor only repeats tasks. Reading verifies every chunk against its address and
every block against the manifest.

Defined cases: a null text has only the end id; rows with equal ids are kept apart, ordered by content; null ids come
first; an empty table gives an empty store.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphsparse.llm import _tokens as T
from graphsparse.llm import _words as W
from graphsparse.llm._io import col, keep, scratch, small_batches

#: Bytes of text that are encoded at once, and rows of a batch: each slice hashes the encoder's known pieces anew.
TOKEN_SLICE, BATCH_ROWS = 6 << 20, 2_000
#: Pieces that the encoder's caches hold: a cache that is smaller than the vocabulary is begun anew again and again.
KNOWN = 1_000_000
#: Ids under the rolling hash, and the odd multiplier of its steps.
WINDOW, STEP = 16, 0x9E3779B1
#: A cut comes after about this many ids, a power of two; never before MIN_CHUNK and always by MAX_CHUNK.
MEAN_CHUNK, MIN_CHUNK, MAX_CHUNK = 256, 64, 2048
OBJECTS = "kind string, bucket int, hash binary, n long, payload binary, doc_id long, n_tokens long, hashes array<binary>, lengths array<int>"


_spread = np.zeros(0, np.uint32)


def _rolled(ids: np.ndarray) -> np.ndarray:
    """32-bit hash of each WINDOW (a power of two) consecutive ids, whose high bits depend on all of them."""
    global _spread
    if len(ids) and int(ids.max()) >= len(_spread):
        _spread = (W.mix(np.arange(1, max(1 << 16, int(ids.max()) + 1) + 1, dtype=np.uint64)) >> W.U64(32)).astype(np.uint32)
    out, width, step = _spread[ids] if len(ids) else np.zeros(0, np.uint32), 1, STEP
    while width < WINDOW:
        out = out[: max(0, len(out) - width)] * np.uint32(step) + out[width:]
        width, step = 2 * width, step * step & 0xFFFFFFFF
    return out


def cuts(streams: list[np.ndarray]) -> list[list[int]]:
    """Ends of the chunks of each id stream."""
    bounds = np.concatenate([[0], np.cumsum([len(x) for x in streams])]).astype(np.int64)
    at = np.flatnonzero(_rolled(np.concatenate([np.zeros(0, np.uint32), *streams])) < (1 << 32) // MEAN_CHUNK)
    owner = np.searchsorted(bounds, at, "right") - 1
    inside = at + WINDOW <= bounds[owner + 1]
    ends, owner = (at - bounds[owner] + WINDOW)[inside], owner[inside]
    split = np.searchsorted(owner, np.arange(len(streams) + 1))
    places, out = ends.tolist(), []
    for k, ids in enumerate(streams):
        mine, last = [], 0
        for end in [*places[split[k] : split[k + 1]], len(ids)]:
            while end - last > MAX_CHUNK:
                last += MAX_CHUNK
                mine.append(last)
            if end > last and (end - last >= MIN_CHUNK or end == len(ids)):
                mine.append(end)
                last = end
        out.append(mine)
    return out


_KINDS = [pa.string(), pa.int32(), pa.binary(), pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.list_(pa.binary()), pa.list_(pa.int32())]


def _rows(kind: str, bucket: list[int] | np.ndarray, **columns: list | np.ndarray | pa.Array) -> pa.RecordBatch:
    """Objects of one kind; the columns of the other are null."""
    columns |= {"kind": pa.repeat(kind, len(bucket)), "bucket": bucket}
    names = [c.split()[0] for c in OBJECTS.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(columns[c], k) if c in columns else pa.nulls(len(bucket), k) for c, k in zip(names, _KINDS, strict=True)], names)


def _objects(docs: DataFrame, id_col: str, text_col: str, tokenizer: str | None, width: int, buckets: int) -> DataFrame:
    """A recipe row per document, and a chunk row for each address that is new to the task."""
    kind = np.dtype(f"<u{width}")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[bytes] = set()
        turn = 0
        for batch in batches:
            for part in W.slices(batch, "t", TOKEN_SLICE):
                streams = list(T.encoded(part.column("t"), tokenizer, KNOWN))
                new, payloads, sizes = [], [], []
                recipes, lengths = [], []
                for ids, ends in zip(streams, cuts(streams), strict=True):
                    raw = ids.astype(kind).tobytes()
                    hashes, size, a = [], [], 0
                    for b in ends:
                        payload = raw[a * width : b * width]
                        hashes.append(h := hashlib.sha256(payload).digest())
                        size.append(b - a)
                        if h not in seen:
                            if len(seen) > 200_000:
                                seen.clear()
                            seen.add(h)
                            new.append(h)
                            payloads.append(payload)
                            sizes.append(b - a)
                        a = b
                    recipes.append(hashes)
                    lengths.append(size)
                yield _rows("chunk", [int.from_bytes(h[:4]) % buckets for h in new], hash=new, n=sizes, payload=payloads)
                turns = (np.arange(turn + 1, turn + len(streams) + 1) % buckets).astype(np.int32)
                yield _rows("recipe", turns, doc_id=part.column("i"), n_tokens=np.array([len(x) for x in streams], np.int64), hashes=recipes, lengths=lengths)
                turn += len(streams)

    return docs.select(col(id_col).cast("long").alias("i"), col(text_col).alias("t")).mapInArrow(run, OBJECTS)


def _once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The first of each chunk among rows sorted by hash; recipes pass."""
    last = None
    for b in batches:
        if b.num_rows:
            h = b.column("hash")
            again = pc.fill_null(pc.equal(h, pa.concat_arrays([pa.array([last], h.type), h.slice(0, len(h) - 1)])), False)
            last = h[len(h) - 1].as_py()
            yield b.filter(pc.invert(again)) if pc.any(again).as_py() else b


def _line(doc_id: str = "doc_id") -> Column:
    """What a recipe hashes to, whatever computes it."""
    return F.sha2(F.concat_ws("|", F.coalesce(F.col(doc_id).cast("string"), F.lit("")), F.col("n_tokens").cast("string"), F.hex(F.array_join(F.transform("hashes", F.hex), ","))), 256)


def _blocks(recipes: DataFrame) -> DataFrame:
    """Leaf hashes of the manifest: one for each block, over its recipes in order; a block is a bounded file."""
    return recipes.groupBy("block").agg(F.sha2(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("place", _line().alias("h")))), lambda x: x["h"]), ""), 256).alias("hash"))


def _tree(leaves: list[tuple[int, str]]) -> list[tuple[int, int, str]]:
    level, rows = 0, [(0, k, h) for k, h in leaves]
    nodes = [h for _, h in leaves]
    while len(nodes) > 1:
        level += 1
        nodes = [hashlib.sha256("".join(nodes[i : i + 2]).encode()).hexdigest() for i in range(0, len(nodes), 2)]
        rows += [(level, k, h) for k, h in enumerate(nodes)]
    return rows


#: Recipes of one block; its leaf hash is taken in one task.
BLOCK = 4096


def write_store(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None, vocabulary: int = 50257) -> None:
    """Writes the store of a table's ids at ``path``."""
    spark = docs.sparkSession
    buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
    objects = _objects(docs, id_col, text_col, tokenizer, 2 if vocabulary <= 1 << 16 else 4, buckets)
    with small_batches(spark, BATCH_ROWS):
        objects.repartition(buckets, "bucket").sortWithinPartitions("hash").mapInArrow(_once, OBJECTS).write.parquet(f"{path}/objects")

    recipes = keep(_read_objects(spark, path, "recipe").select("doc_id", "n_tokens", "hashes", "lengths").repartitionByRange(buckets, F.col("doc_id").asc_nulls_first(), "n_tokens", "hashes").sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "n_tokens", "hashes").withColumn("pid", F.spark_partition_id()))
    counts = sorted((r[0], r[1]) for r in recipes.groupBy("pid").count().collect())  # a row for each partition
    base, at = {}, 0
    for pid, n in counts:
        base[pid], at = at, at + n
    first = F.element_at(F.create_map(*[F.lit(x) for kv in base.items() for x in kv]), F.col("pid")) if base else F.lit(0)
    within = F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)
    placed = recipes.select((within + first).cast("long").alias("place"), "doc_id", "n_tokens", "hashes", "lengths")
    placed = placed.select(F.expr(f"place div {BLOCK}").alias("block"), "*")
    placed.write.parquet(f"{path}/recipes")
    leaves = [(int(r[0]), r[1]) for r in _blocks(spark.read.parquet(f"{path}/recipes")).orderBy("block").collect()]  # a hash for each 4096 documents
    spark.createDataFrame(_tree(leaves), "level int, node int, hash string").coalesce(1).write.parquet(f"{path}/manifest")


def _read_objects(spark: SparkSession, path: str, kind: str) -> DataFrame:
    return spark.read.schema(OBJECTS).parquet(f"{path}/objects").where(F.col("kind") == kind)


def read_recipes(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(f"{path}/recipes")


def check_manifest(spark: SparkSession, path: str) -> None:
    """Raises unless every block of recipes and every node of the tree hash as the manifest says."""
    stored = sorted(tuple(r) for r in spark.read.parquet(f"{path}/manifest").collect())
    leaves = [(int(r[0]), r[1]) for r in _blocks(read_recipes(spark, path)).orderBy("block").collect()]
    if stored != sorted(_tree(leaves)):
        raise ValueError("the recipes don't match the manifest")


def _verified(raw: bytes, address: bytes) -> bytes:
    if hashlib.sha256(raw).digest() != address:
        raise ValueError("a chunk doesn't match its address")
    return raw


def read_ids(spark: SparkSession, path: str) -> DataFrame:
    """place, doc_id and the ids of each document, rebuilt from verified chunks."""

    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = [np.frombuffer(_verified(p, h), f"<u{len(p) // n}").astype(np.int32) for h, n, p in zip(*(b.column(c).to_pylist() for c in ("hash", "n", "payload")), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column("hash"), pa.array(ids, pa.list_(pa.int32()))], ["hash", "ids"])

    chunks = _read_objects(spark, path, "chunk").select("hash", "n", "payload").mapInArrow(unpack, "hash binary, ids array<int>")
    parts = read_recipes(spark, path).select("place", "doc_id", F.posexplode("hashes").alias("k", "hash")).join(chunks, "hash")
    return parts.groupBy("place", "doc_id").agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("k", "ids"))), lambda x: x["ids"])).alias("ids"))


_POLY = 0xEDB88320


def _times(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Products of polynomials modulo the CRC-32 polynomial, bits reversed."""
    out, b = np.zeros(np.broadcast(a, b).shape, np.uint32), np.broadcast_to(b, np.broadcast(a, b).shape).copy()
    for k in range(31, -1, -1):
        out ^= np.where((a >> np.uint32(k)) & np.uint32(1), b, np.uint32(0)).astype(np.uint32)
        b = (b >> np.uint32(1)) ^ np.where(b & np.uint32(1), np.uint32(_POLY), np.uint32(0)).astype(np.uint32)
    return out


def _shifts(most: int) -> np.ndarray:
    """x**(32 n) modulo the polynomial, for n ids of 4 bytes, n = 0 .. most."""
    out = np.array([0x80000000], np.uint32)
    step = np.array([0x80000000], np.uint32)
    for _ in range(32):
        step = (step >> np.uint32(1)) ^ np.where(step & np.uint32(1), np.uint32(_POLY), np.uint32(0)).astype(np.uint32)
    while len(out) <= most:
        out = np.concatenate([out, _times(out, step)])
        step = _times(step, step)
    return out


def checksums(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, n_tokens and the CRC-32 of the ids of every document, from the files.

    Every chunk is read, verified and summed once; a document's sum is combined from its chunks' in recipe order.
    """

    def summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            n, crc = b.column("n").to_pylist(), []
            for h, k, p in zip(b.column("hash").to_pylist(), n, b.column("payload").to_pylist(), strict=True):
                crc.append(zlib.crc32(np.frombuffer(_verified(p, h), f"<u{len(p) // k}").astype("<u4").tobytes()))
            yield pa.RecordBatch.from_arrays([b.column("hash"), b.column("n"), pa.array(crc, pa.int64())], ["hash", "n", "crc"])

    def combined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shift = _shifts(MAX_CHUNK)
        for b in batches:
            parts = b.column("parts")
            bounds = np.asarray(parts.offsets).astype(np.int64)
            flat = parts.values
            n, crc = (flat.field(c).to_numpy(zero_copy_only=False) for c in ("n", "crc"))
            size = np.diff(bounds)
            total, tokens = np.zeros(len(size), np.uint32), np.zeros(len(size), np.int64)
            for k in range(int(size.max(initial=0))):
                live = np.flatnonzero(size > k)
                at = bounds[live] + k
                total[live] = _times(shift[n[at]], total[live]) ^ crc[at].astype(np.uint32)
                tokens[live] += n[at]
            yield pa.RecordBatch.from_arrays([b.column("place"), b.column("doc_id"), pa.array(tokens), pa.array(total.astype(np.int64))], ["place", "doc_id", "n_tokens", "ids_crc32"])

    sums = _read_objects(spark, path, "chunk").select("hash", "n", "payload").mapInArrow(summed, "hash binary, n long, crc long")
    parts = read_recipes(spark, path).select("place", "doc_id", F.posexplode("hashes").alias("k", "hash")).join(sums, "hash")
    gathered = parts.groupBy("place", "doc_id").agg(F.array_sort(F.collect_list(F.struct("k", "n", "crc"))).alias("parts"))
    docs = keep(gathered.mapInArrow(combined, "place long, doc_id long, n_tokens long, ids_crc32 long"))
    # running total: within blocks of consecutive documents, and over the blocks
    blocks = docs.groupBy(F.expr(f"place div {BLOCK}").alias("block")).agg(F.sum("n_tokens").alias("n"))
    far = blocks.groupBy(F.expr(f"block div {BLOCK}").alias("far")).agg(F.sum("n").alias("n"))
    before = Window.rowsBetween(Window.unboundedPreceding, -1)
    far = far.select("far", F.coalesce(F.sum("n").over(before.orderBy("far")), F.lit(0)).alias("far0"))  # a row for each 16 million documents
    blocks = blocks.withColumn("far", F.expr(f"block div {BLOCK}")).join(far, "far")
    blocks = blocks.select("block", (F.col("far0") + F.coalesce(F.sum("n").over(before.partitionBy("far").orderBy("block")), F.lit(0))).alias("block0"))
    docs = docs.withColumn("block", F.expr(f"place div {BLOCK}")).join(blocks, "block")
    start = F.col("block0") + F.coalesce(F.sum("n_tokens").over(before.partitionBy("block").orderBy("place")), F.lit(0))
    return docs.select("doc_id", start.alias("start"), "n_tokens", "ids_crc32")


def op5_content_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark, "ids")
    write_store(spark.read.parquet(f"{sf_dir}/documents.parquet"), path)
    check_manifest(spark, path)
    return checksums(spark, path)
