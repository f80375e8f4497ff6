"""Exact dedup with an extendible-hash index on shared files."""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import released, shared_dir, stored

#: Entries a bucket holds before it is split, at least; buckets of an index, about, from which on they hold more instead; bits
#: of the key that the directory looks at first, adds at a time, and at most.
CAPACITY, MOST_BUCKETS, BITS, STEP, MOST_BITS = 4096, 4096, 12, 4, 24
#: Bytes of compressed texts that a task remembers, so that later copies of one send no bytes.
REMEMBERED = 24 << 20


class Directory:
    """Extendible hashing: 2**depth slots, by a key's leading bits, that point to buckets of their own depth."""

    def __init__(self, cells: dict[int, int], capacity: int = CAPACITY, bits: int = BITS):
        """cells: entries for each value of the first `bits` bits of the keys."""
        self.bits, self.depth, self.slots = bits, 0, [0]
        self.buckets = [(0, 0)]  # (prefix, depth)
        counts = np.zeros(1 << bits, dtype=np.int64)
        for cell, n in cells.items():
            counts[cell] = n
        self.sums = np.concatenate([[0], np.cumsum(counts)])
        todo = [0]
        while todo:
            k = todo.pop()
            if self.entries(k) > capacity and self.buckets[k][1] < bits:
                todo += [k, self.split(k)]

    def entries(self, bucket: int) -> int:
        prefix, depth = self.buckets[bucket]
        width = self.bits - depth
        return int(self.sums[(prefix + 1) << width] - self.sums[prefix << width])

    def split(self, bucket: int) -> int:
        """Splits a bucket on its next bit, doubling the directory where the bucket is as deep as that; the new one."""
        prefix, depth = self.buckets[bucket]
        if depth == self.depth:
            self.slots = [b for b in self.slots for _ in range(2)]
            self.depth += 1
        self.buckets[bucket] = (2 * prefix, depth + 1)
        self.buckets.append((2 * prefix + 1, depth + 1))
        width = self.depth - depth - 1
        at = (2 * prefix + 1) << width
        self.slots[at : at + (1 << width)] = [len(self.buckets) - 1] * (1 << width)
        return len(self.buckets) - 1

    def owners(self) -> np.ndarray:
        """Bucket numbers for each cell, in key order, so that ranges of numbers are ranges of keys."""
        order = {b: n for n, b in enumerate(dict.fromkeys(self.slots))}
        return np.repeat(np.asarray([order[b] for b in self.slots], dtype=np.int32), 1 << (self.bits - self.depth))


SCHEMA = "part long, same long, h long, sha string, n long, max_doc long, doc_ids array<bigint>, z binary"


def entries(docs: DataFrame) -> DataFrame:
    """One row for each different text of a batch: its key h, digest, compressed bytes z, and the doc_ids that have it. A
    text that its task remembers from an earlier batch has no z, but `same`, the row that has."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        pack = zstandard.ZstdCompressor(level=1, write_content_size=True).compress
        part = TaskContext.get().partitionId() << 32
        first: dict[bytes, tuple[int, bytes]] = {}
        used = 0
        for batch in batches:
            groups: dict[bytes, list] = {}
            for doc, text in zip(batch["doc_id"].to_pylist(), batch["text"].to_pylist(), strict=True):
                groups.setdefault((text or "").encode().lower(), []).append(doc)  # bytes.lower() knows A-Z only
            digests = [hashlib.sha256(t) for t in groups]
            docs, same, packed = list(groups.values()), [], []
            for k, (text, d) in enumerate(zip(groups, digests, strict=True)):
                z = pack(text)
                known = first.get(d.digest())
                if known and known[1] == z:
                    same.append(known[0])
                    packed.append(None)
                    continue
                same.append(None)
                packed.append(z)
                used += len(z) + 200
                if used > REMEMBERED:
                    first.clear()
                    used = len(z) + 200
                first[d.digest()] = (part + k, z)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(range(part, part + len(docs)), pa.int64()), pa.array(same, pa.int64()), pa.array([int.from_bytes(d.digest()[:8], "big", signed=True) for d in digests], pa.int64()),
                    pa.array([d.hexdigest() for d in digests], pa.string()), pa.array([len(x) for x in docs], pa.int64()),
                    pa.array([max((i for i in x if i is not None), default=None) for x in docs], pa.int64()), pa.array(docs, pa.list_(pa.int64())), pa.array(packed, pa.binary()),
                ],
                ["part", "same", "h", "sha", "n", "max_doc", "doc_ids", "z"],
            )
            part += len(docs)

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(released(run), SCHEMA)


def directory(found: DataFrame, capacity: int) -> tuple[Directory, int]:
    """The directory for entries(h), and the bits that it looks at. It looks at more bits as long as some bucket that holds
    different keys is overfull; what is left then is chained in its bucket."""
    bits = BITS
    while True:
        cells = found.groupBy(F.shiftrightunsigned("h", 64 - bits).cast("int").alias("cell")).agg(F.count("*").alias("n"), (F.min("h") < F.max("h")).alias("apart")).collect()  # 2**bits rows at most
        most = max(capacity, sum(r["n"] for r in cells) // MOST_BUCKETS)
        if bits >= MOST_BITS or not any(r["n"] > most and r["apart"] for r in cells):
            return Directory({r["cell"]: r["n"] for r in cells}, most, bits), bits
        bits += STEP


def build_index(found: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """bucket, part, h, z, link of all entries(part, h, z): the index on shared files, a folder for each bucket.

    Owner tasks take buckets, which are key ranges, go through their entries in the order of the keys, and compare the
    bytes of those that have one key: texts that share a key but differ are links of one chain. Only the different texts
    of one key are held at a time."""
    spark = found.sparkSession
    made, bits = directory(found, capacity)
    slots = spark.sparkContext.broadcast(made.owners())

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            bucket = slots.value[(batch["h"].to_numpy().view(np.uint64) >> np.uint64(64 - bits)).astype(np.int64)]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(bucket, pa.int32())], [*batch.schema.names, "bucket"])

    routed = found.select("part", "h", "z").mapInArrow(released(route), "part long, h long, z binary, bucket int")
    owned = routed.repartition("bucket").sortWithinPartitions("bucket", "h", "part")
    path = f"{shared_dir(spark)}/exact-index-{uuid.uuid4().hex}"
    chained(owned).write.partitionBy("bucket").parquet(path)
    return spark.read.schema("part long, h long, z binary, link int, bucket int").parquet(path)


def chained(owned: DataFrame) -> DataFrame:
    """owned(part, h, z, bucket), sorted by key, with the link of each entry in its key's chain."""

    def own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        unpack = zstandard.ZstdDecompressor().decompress
        key, chain = None, []
        for batch in batches:
            links = []
            for h, z in zip(batch["h"].to_pylist(), batch["z"].to_pylist(), strict=True):
                if h != key:
                    key, chain = h, []
                # equal bytes may be compressed in two ways, so unequal ones are compared as they were
                k = next((k for k, other in enumerate(chain) if other == z or unpack(other) == unpack(z)), len(chain))
                if k == len(chain):
                    chain.append(z)
                links.append(k)
            yield pa.RecordBatch.from_arrays([batch["part"], batch["h"], batch["z"], pa.array(links, pa.int32()), batch["bucket"]], ["part", "h", "z", "link", "bucket"])

    return owned.select("part", "h", "z", "bucket").mapInArrow(released(own), "part long, h long, z binary, link int, bucket int")


def exact_groups(docs: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 for each row of docs(doc_id, text).

    Texts are equal when their bytes are after lower-casing A-Z; null counts as empty. The row with the largest doc_id
    stays (null ranks lowest); of rows that share that doc_id just one is `kept`. Every text enters the index; copies
    meet first within a task, so a hot text enters it about once for each task. Other columns play no part."""
    found = stored(entries(docs), "exact-entries")
    index = build_index(found.where("z IS NOT NULL"), capacity)
    linked = index.select("part", "h", "link")
    light = found.select("part", "sha", "n", "max_doc", "doc_ids", F.coalesce("same", "part").alias("entry"))
    placed = stored(light.select("part", "entry", "n", "max_doc").join(linked.withColumnRenamed("part", "entry"), "entry").drop("entry"), "exact-chains")
    sums = placed.groupBy("h", "link").agg(F.sum("n").alias("group_size"), F.max(F.struct("max_doc", (-F.col("part")).alias("part"))).alias("best"))
    kept = placed.select("part", "h", "link").join(sums, ["h", "link"]).select("part", "group_size", F.col("best.max_doc").alias("keep_id"), (-F.col("best.part")).alias("keep_part"))
    out = light.join(kept, "part").select("part", "sha", "max_doc", "doc_ids", "group_size", "keep_id", "keep_part")
    first = F.when(F.col("max_doc").isNull(), F.lit(0)).otherwise(F.array_position("doc_ids", F.col("max_doc")) - 1)
    out = out.withColumn("_at", first).select("part", "keep_part", "_at", "sha", "group_size", "keep_id", F.posexplode("doc_ids").alias("_pos", "doc_id"))
    stays = (F.col("part") == F.col("keep_part")) & (F.col("_pos") == F.col("_at"))
    return out.select("doc_id", "keep_id", "group_size", stays.alias("kept"), F.col("sha").alias("text_sha256"))
