"""A content-addressed store of token ids.

A document's ids are cut into chunks where a rolling hash of the last 16 ids says so, so equal passages give equal
chunks wherever they stand. Files of a store, all Parquet:

- `chunks`: digest, width (bytes of an id), data (zstandard-compressed little-endian ids); each digest once.
- `recipes`: in ascending doc_id order, in range-partitioned files: part, block, doc_id, row, n_tokens, digests, root
  (the hash of the digests). `row` tells rows of one doc_id apart.
- `manifest`: part, n_docs, n_tokens, start (ids of all documents before the part), root. A part's root hashes the
  roots of its blocks, a block's those of its documents; the store's root hashes those of the parts.

Reading joins recipes with chunks, checks every chunk against its digest, every document against its root and its
count, and the manifest against the recipes; any difference raises.

Defined results: null and empty texts are the end id alone; very long texts are encoded whole, in chunks of bounded size;
null ids come first; rows with one doc_id, equal or not, each have their place, in the order of `row`; a chunk that very
many documents share is broadcast to them; an empty table makes an empty store; only id and text are read, so further
columns, whatever their names, do not matter; ids are whole numbers (others fail in the cast).
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dirloc.llm import common, tokens
from dirloc.plans import joins, lineage

LEAST, MOST, MASK_BITS = 256, 4096, 10
#: A block of the hash tree has so many documents.
BLOCK = 1024
_GEAR = np.random.default_rng(0).integers(0, 1 << 63, 1 << 16, np.uint64)


def cuts(ids: np.ndarray) -> list[int]:
    """Ends of the chunks of a document."""
    n = len(ids)
    if n <= LEAST:
        return [n]
    h = _GEAR[ids & 0xFFFF]
    for s in (1, 2, 4, 8):  # after these, h sums the last 16 ids, each shifted by its distance
        more = h.copy()
        more[s:] += h[:-s] << np.uint64(s)
        h = more
    marks = np.flatnonzero(h >> np.uint64(64 - MASK_BITS) == 0) + 1
    out, at = [], 0
    while n - at > LEAST:
        k = int(np.searchsorted(marks, at + LEAST))
        at = min(int(marks[k]) if k < len(marks) else n, at + MOST, n)
        out.append(at)
    if at < n:
        out.append(n)
    return out


def digest(data: bytes) -> bytes:
    return hashlib.blake2b(data, digest_size=16).digest()


def _root(hashes: Column) -> Column:
    return F.sha2(F.array_join(hashes, ","), 256)


def _encoded(docs: DataFrame, file: str, end: int, doc_id: str, text: str) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, pack = tokens.encoder(file), zstandard.ZstdCompressor(level=3, write_content_size=True)
        row = TaskContext.get().partitionId() << 33
        width = enc.kind.itemsize
        for batch in common.pieces(batches, 1):
            counts, offsets, digests, packed = [], [0], [], []
            for ids in enc.each(batch.column(1), end):
                counts.append(len(ids))
                data, ends = ids.tobytes(), cuts(ids)
                for a, b in zip([0, *ends], ends, strict=False):
                    part = data[a * width : b * width]
                    digests.append(digest(part))
                    packed.append(pack.compress(part))
                offsets.append(len(digests))
            chunks = pa.StructArray.from_arrays([pa.array(digests, pa.binary()), pa.array(np.full(len(digests), width, np.int32)), pa.array(packed, pa.binary())], names=["digest", "width", "data"])
            rows = np.arange(row, row + batch.num_rows)
            row += batch.num_rows
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows), pa.array(counts, pa.int64()), pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), chunks)], names=["doc_id", "row", "n_tokens", "chunks"])

    wanted = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return wanted.mapInArrow(lineage.lean(run), "doc_id long, row long, n_tokens long, chunks array<struct<digest: binary, width: int, data: binary>>")


def write(docs: DataFrame, path: str, *, file: str | None = None, end: int = 2, doc_id: str = "doc_id", text: str = "text") -> None:
    """Encodes whole texts, each followed by `end`, into a new store at `path`."""
    spark = docs.sparkSession
    staged = lineage.stage(_encoded(docs, file or tokens.path(), end, doc_id, text), "encoded")
    chunk = staged.select(F.explode("chunks").alias("c")).select("c.*").dropDuplicates(["digest"])
    chunk.write.option("compression", "none").parquet(f"{path}/chunks")
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    recipes = staged.select("doc_id", "row", "n_tokens", F.col("chunks.digest").alias("digests")).repartitionByRange(parts, "doc_id", "row").sortWithinPartitions("doc_id", "row")
    recipes = recipes.select(F.spark_partition_id().alias("part"), "doc_id", "row", "n_tokens", "digests", _root(F.transform("digests", F.hex)).alias("root"))
    recipes.write.parquet(f"{path}/recipes")
    _manifest(_recipes(spark, path)).write.parquet(f"{path}/manifest")
    lineage.drop_staged(staged)


def _recipes(spark: SparkSession, path: str) -> DataFrame:
    """With `within` (ids before the document in its part) and `block`."""
    w = Window.partitionBy("part").orderBy("doc_id", "row")
    df = spark.read.parquet(f"{path}/recipes")
    before = F.coalesce(F.sum("n_tokens").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return df.select("*", before.cast("long").alias("within"), F.floor((F.row_number().over(w) - 1) / BLOCK).alias("block"))


def _manifest(recipes: DataFrame) -> DataFrame:
    """A row for each part; lists are of a block's documents or of a part's blocks."""
    ordered = lambda by: F.transform(F.sort_array(F.collect_list(F.struct(*by, "root"))), lambda x: x["root"])
    blocks = recipes.groupBy("part", "block").agg(F.count("*").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"), _root(ordered(["within", "row"])).alias("root"))
    part = blocks.groupBy("part").agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"), _root(ordered(["block"])).alias("root"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each file
    return part.select("part", "n_docs", "n_tokens", F.coalesce(F.sum("n_tokens").over(before), F.lit(0)).cast("long").alias("start"), "root")


def verify(spark: SparkSession, path: str) -> str:
    """The store's root; raises if the manifest and the recipes differ. A row for each part reaches the driver."""
    manifest = spark.read.parquet(f"{path}/manifest")
    said = sorted(map(tuple, manifest.collect()))
    if said != sorted(map(tuple, _manifest(_recipes(spark, path)).collect())):
        raise ValueError(f"{path}: manifest and recipes differ")
    return hashlib.sha256(",".join(r[4] for r in said).encode()).hexdigest()


def read(spark: SparkSession, path: str, *, with_ids: bool = False) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 and, if wanted, ids, from a store's files; every hash is checked."""
    recipes, manifest = _recipes(spark, path), spark.read.parquet(f"{path}/manifest").select("part", F.col("start").alias("base"))
    placed = recipes.join(F.broadcast(manifest), "part").withColumn("start", F.col("base") + F.col("within"))
    asked = placed.select("doc_id", "row", "start", "n_tokens", "root", F.posexplode("digests").alias("pos", "digest"))
    found = joins.split(asked, spark.read.parquet(f"{path}/chunks"), ["digest"], how="left")
    docs = found.groupBy("doc_id", "row", "start", "n_tokens", "root").agg(F.sort_array(F.collect_list(F.struct("pos", "digest", "width", "data"))).alias("chunks"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor()
        for batch in batches:
            crcs, kept = [], []
            chunks, offsets = batch.column(5), batch.column(5).offsets.to_pylist()
            said, widths, packed = (pc.struct_field(chunks.values, k).to_pylist() for k in ("digest", "width", "data"))
            for n, root, a, b in zip(batch.column(3).to_pylist(), batch.column(4).to_pylist(), offsets, offsets[1:], strict=False):
                data = []
                for d, width, p in zip(said[a:b], widths[a:b], packed[a:b], strict=True):
                    p = p is not None and unpack.decompress(p)
                    if p is False or digest(p) != d:
                        raise ValueError(f"chunk {d.hex()} is missing or damaged")
                    data.append(np.frombuffer(p, f"<u{width}").astype("<u4"))
                ids = np.concatenate(data)
                if len(ids) != n or hashlib.sha256(",".join(d.hex().upper() for d in said[a:b]).encode()).hexdigest() != root:
                    raise ValueError("a document differs from its recipe")
                crcs.append(zlib.crc32(ids.tobytes()))
                if with_ids:
                    kept.append(ids)
            out = [batch.column(0), batch.column(2), batch.column(3), pa.array(crcs, pa.int64())]
            yield pa.RecordBatch.from_arrays(out + [pa.array(kept, pa.list_(pa.int32()))] * with_ids, names=["doc_id", "start", "n_tokens", "ids_crc32", *["ids"] * with_ids])

    return docs.mapInArrow(lineage.lean(run), "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<int>" * with_ids)


def round_trip(docs: DataFrame, *, file: str | None = None) -> DataFrame:
    """Writes a store in the shared folder, checks it, and reads it back; it goes when this process ends."""
    spark = docs.sparkSession
    path = f"{lineage.shared_dir(spark)}/token-store-{uuid.uuid4().hex}"
    lineage.forget(spark, path)
    write(docs, path, file=file)
    verify(spark, path)
    return read(spark, path)
