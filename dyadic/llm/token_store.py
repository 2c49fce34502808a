"""Content-addressed store of token ids.

Rolling hashes cut each document's id stream into chunks; a chunk is stored once,
under the digest of its bytes, however many documents hold it. A document is a
recipe: the digests of its chunks in order, with a Merkle root over them. Recipes
lie in ascending order of document id, in files that are numbered in that order,
each with the number of ids before it; a manifest has the Merkle roots of the
recipe files and of the store.

Layout below the store's folder (Parquet): ``chunks`` (digest, payload: ids as
little-endian unsigned integers of 16 bits if the vocabulary fits, else 32),
``recipes`` (part, doc_id, n_tokens, digests, counts, root, start), ``manifest``
(part, first_doc, last_doc, n_docs, n_tokens, root, width, store_root).

Reading for checks needs no payload shuffle: a chunk's crc32 is taken where it is
read, and a document's crc32 is the sum over GF(2) of its chunks' values times
powers of x, which an aggregation adds up.

Defined results: null or empty text is the end id alone; repeated rows are stored
as documents of their own, ordered by id and then by root; rows with a null id
come first; the string of an added token is that token, as the library has it; other
columns are ignored; an empty table gives an empty store.
"""

from __future__ import annotations

import hashlib
import json
import os
import uuid
import zlib
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dyadic.llm.common import map_blocks, remove_folder
from dyadic.llm.pretokens import Encoder, of_this_run, text_list

BLOCK_BYTES = 2 << 20
END_ID = 2
#: Chunk sizes in ids: least, aim, most.
LEAST, AIM, MOST = 128, 512, 4096
_WINDOW_STEPS = (1, 2, 4, 8)  # a window of 16 ids
_BASE = 0xD6E8FEB86659FD93


class LibraryEncoder:
    """Ids of texts by the tokenizers library, as its ``encode`` with ``add_special_tokens=False`` gives them.

    Each distinct pre-token goes through the library once and is kept in the memo. Texts that
    hold the string of an added token (as ``<|endoftext|>``) go through it whole, and so
    do all texts of a tokenizer whose parts aren't those of plain byte-level BPE.
    """

    def __init__(self, path: str, memo: int = 1_000_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        parts = json.loads(self.tokenizer.to_str())
        self.added = [x["content"] for x in parts["added_tokens"]]
        before = parts["pre_tokenizer"] or {}
        self.plain = parts["normalizer"] is None and parts["truncation"] is None and parts["padding"] is None and before.get("type") == "ByteLevel" and before["use_regex"] and not before["add_prefix_space"]
        self.memo = Encoder(self._encode, memo)

    def _encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        lists = [e.ids for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]
        sizes = np.fromiter(map(len, lists), np.int64, len(lists))
        return np.fromiter(chain.from_iterable(lists), np.uint32, int(sizes.sum())), sizes

    def ids(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts in a row, and the number of ids before each text."""
        apart = [i for i, t in enumerate(texts) if not self.plain or any(a in t for a in self.added)]
        if not apart:
            return self.memo.ids(texts)
        rest = list(texts)
        for i in apart:
            rest[i] = ""
        ids, cut = self.memo.ids(rest)
        lists = np.split(ids, cut[1:-1])
        for i in apart:  # one at a time, as such texts may be long
            lists[i] = self._encode([texts[i]])[0]
        return np.concatenate(lists), np.concatenate([[0], np.cumsum([len(x) for x in lists])])


def id_width(path: str) -> int:
    from tokenizers import Tokenizer

    return 2 if Tokenizer.from_file(path).get_vocab_size() <= 1 << 16 else 4


def rolling(ids: np.ndarray) -> np.ndarray:
    """Polynomial hash of the 16 ids that end at each place, by doubling."""
    h = (ids.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    h ^= h >> np.uint64(29)
    for step in _WINDOW_STEPS:
        if len(h) > step:
            factor = np.uint64(pow(_BASE, step, 1 << 64))
            new = h.copy()
            new[step:] += h[:-step] * factor
            h = new
    return (h ^ (h >> np.uint64(32))) * np.uint64(_BASE)


def cut_points(ids: np.ndarray, offsets: np.ndarray, least: int = LEAST, aim: int = AIM, most: int = MOST) -> list[list[int]]:
    """Ends of the chunks of each document (relative): a window's hash decides, within the bounds of size."""
    marks = np.flatnonzero((rolling(ids) >> np.uint64(40)) % np.uint64(max(1, aim - least)) == 0) + 1
    cut = np.searchsorted(marks, offsets, side="right")
    out = []
    for lo, hi, a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), cut[:-1].tolist(), cut[1:].tolist(), strict=True):
        ends, at = [], lo
        for m in marks[a:b].tolist():
            while m - at > most:
                at += most
                ends.append(at - lo)
            if m - at >= least and m < hi:
                at = m
                ends.append(at - lo)
        while hi - at > most:
            at += most
            ends.append(at - lo)
        if hi > at:
            ends.append(hi - lo)
        out.append(ends)
    return out


def merkle_root(digests: list[bytes]) -> bytes:
    """Root over leaves in order; an odd node goes up as it is."""
    level = [hashlib.sha256(b"\x00" + d).digest() for d in digests] or [hashlib.sha256(b"\x00").digest()]
    while len(level) > 1:
        level = [hashlib.sha256(b"\x01" + b"".join(level[i : i + 2])).digest() if i + 1 < len(level) else level[i] for i in range(0, len(level), 2)]
    return level[0]


def chunk_digest(payload: bytes) -> bytes:
    """The first 128 bits of a chunk's SHA-256: the address it is stored under."""
    return hashlib.sha256(payload).digest()[:16]


_ROWS = "kind string, doc_id bigint, digest binary, payload binary, counts array<int>, root binary"


def write_store(docs: DataFrame, folder: str, tokenizer_path: str, end_id: int = END_ID) -> None:
    """Encodes whole texts and writes the store."""
    spark = docs.sparkSession
    width = id_width(tokenizer_path)
    run = uuid.uuid4().hex

    def make():
        encoder, seen = of_this_run(run, lambda: LibraryEncoder(tokenizer_path)), set()

        def work(block):
            ids, cut = encoder.ids(text_list(block.column(1)))
            n = len(cut) - 1
            whole = np.insert(ids, cut[1:], end_id)
            offsets = cut + np.arange(n + 1)
            small = whole.astype("<u2" if width == 2 else "<u4")
            held, payloads, digest_of, counts_of, roots = [], [], [], [], []
            for lo, ends in zip(offsets[:-1].tolist(), cut_points(whole, offsets), strict=True):
                digests, at = [], lo
                for end in ends:
                    payload = small[at : lo + end].tobytes()
                    digest = chunk_digest(payload)
                    if digest not in seen:
                        seen.add(digest)
                        held.append(digest)
                        payloads.append(payload)
                    digests.append(digest)
                    at = lo + end
                digest_of.append(b"".join(digests))
                counts_of.append(np.diff(ends, prepend=0))
                roots.append(merkle_root(digests))
            listed = pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, counts_of)]), pa.int32()), pa.array(np.concatenate([*counts_of, np.zeros(0, np.int64)]), pa.int32()))
            m, types = len(held), [pa.string(), pa.int64(), pa.binary(), pa.binary(), pa.list_(pa.int32()), pa.binary()]
            names = ["kind", "doc_id", "digest", "payload", "counts", "root"]
            none = lambda k, size: pa.nulls(size, types[k])
            chunks = [pa.array(["chunk"] * m, types[0]), none(1, m), pa.array(held, types[2]), pa.array(payloads, types[3]), none(4, m), none(5, m)]
            recipes = [pa.array(["recipe"] * n, types[0]), block.column(0).cast(pa.int64()), pa.array(digest_of, types[2]), none(3, n), listed, pa.array(roots, types[5])]
            return [pa.RecordBatch.from_arrays(x, names) for x in (chunks, recipes)]

        return work

    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = map_blocks(docs, ["doc_id", "text"], _ROWS, make, max_bytes=BLOCK_BYTES)
    # One pass and one shuffle: chunks meet their equals, recipes are dealt out evenly, both are written by kind.
    dealt = rows.repartition(parts, F.when(F.col("kind") == "chunk", F.xxhash64("digest")).otherwise(F.xxhash64("doc_id", "root")))

    def unique(batches):
        seen = set()
        for batch in batches:
            keep = []
            for kind, digest in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), strict=True):
                keep.append(kind != "chunk" or digest not in seen)
                if kind == "chunk":
                    seen.add(digest)
            yield batch.filter(pa.array(keep, pa.bool_()))

    dealt.mapInArrow(unique, _ROWS).write.partitionBy("kind").parquet(f"{folder}/rows")
    written = spark.read.schema(_ROWS).parquet(f"{folder}/rows")
    recipes = written.where("kind = 'recipe'").select("doc_id", F.aggregate("counts", F.lit(0).cast("long"), lambda a, x: a + x).alias("n_tokens"), F.col("digest").alias("digests"), "counts", "root")
    recipes.repartitionByRange(max(1, parts // 4), F.asc_nulls_first("doc_id"), "root").withColumn("part", F.spark_partition_id()).sortWithinPartitions(F.asc_nulls_first("doc_id"), "root").write.parquet(f"{folder}/unnumbered")
    laid = spark.read.parquet(f"{folder}/unnumbered")
    totals = laid.groupBy("part").agg(F.sum("n_tokens").alias("n")).orderBy("part").collect()
    before = np.concatenate([[0], np.cumsum([r["n"] for r in totals])]).tolist()
    base = F.create_map(*[F.lit(x) for r, b in zip(totals, before, strict=False) for x in (r["part"], int(b))]) if totals else F.create_map(F.lit(0), F.lit(0))
    running = Window.partitionBy("part").orderBy(F.asc_nulls_first("doc_id"), "root")
    start = base[F.col("part")].cast("long") + F.sum("n_tokens").over(running.rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("n_tokens")
    laid.withColumn("start", start).write.parquet(f"{folder}/recipes")
    remove_folder(spark, f"{folder}/unnumbered")
    numbered = spark.read.parquet(f"{folder}/recipes")
    roots = numbered.groupBy("part").agg(F.min("doc_id").alias("first_doc"), F.max("doc_id").alias("last_doc"), F.count("*").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"), F.sha2(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("start", F.hex("root").alias("root")))), lambda x: x["root"]), "").cast("binary"), 256).alias("root"))
    roots = roots.withColumn("width", F.lit(width))
    whole = hashlib.sha256("".join(r["root"] for r in roots.select("part", "root").orderBy("part").collect()).encode()).hexdigest()
    roots.withColumn("store_root", F.lit(whole)).write.parquet(f"{folder}/manifest")


def _chunks(spark: SparkSession, folder: str) -> DataFrame:
    return spark.read.schema(_ROWS).parquet(f"{folder}/rows").where("kind = 'chunk'").select("digest", "payload")


def _recipes(spark: SparkSession, folder: str) -> DataFrame:
    schema = "doc_id bigint, n_tokens bigint, digests binary, counts array<int>, root binary, part int, start bigint"
    return spark.read.schema(schema).parquet(f"{folder}/recipes")


def _times(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Product of reflected polynomials modulo the crc32 polynomial."""
    a, b = a.astype(np.uint32), b.astype(np.uint32)
    out = np.zeros(np.broadcast(a, b).shape, np.uint32)
    b = np.broadcast_to(b, out.shape).copy()
    for k in range(31, -1, -1):
        out ^= np.where((a >> np.uint32(k)) & np.uint32(1) == 1, b, np.uint32(0))
        b = np.where(b & np.uint32(1) == 1, (b >> np.uint32(1)) ^ np.uint32(0xEDB88320), b >> np.uint32(1))
    return out


def shifted_crc(crc: np.ndarray, n_bytes: np.ndarray) -> np.ndarray:
    """crc32 values moved before ``n_bytes`` further bytes: their part of the joint crc32."""
    power = np.full(len(crc), 0x80000000, np.uint32)
    square = np.array([0x00800000], np.uint32)  # x to the eighth
    rest = n_bytes.astype(np.int64)
    while rest.any():
        odd = rest & 1 == 1
        power[odd] = _times(power[odd], square)
        square = _times(square, square)
        rest = rest >> 1
    return _times(power, crc)


def read_digests(spark: SparkSession, folder: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) from the files: each chunk is checked against its digest, each recipe against its root."""
    width = next(iter(spark.read.parquet(f"{folder}/manifest").select("width").limit(1).collect()), [2])[0]

    def sums(batches):
        for batch in batches:
            crc, n = [], []
            for digest, payload in zip(batch.column(0), batch.column(1), strict=True):
                data = payload.as_buffer()
                if chunk_digest(data) != digest.as_py():
                    raise ValueError("a chunk's bytes do not match its digest")
                ids = np.frombuffer(data, "<u2" if width == 2 else "<u4").astype("<u4")
                crc.append(zlib.crc32(ids))
                n.append(len(ids))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(crc, pa.int64()), pa.array(n, pa.int64())], ["digest", "crc", "n"])

    def steps(batches):
        for batch in batches:
            doc, start, digest, after = [], [], [], []
            for d, s, joined, counts, root in zip(*(batch.column(k).to_pylist() for k in range(5)), strict=True):
                digests = [joined[i : i + 16] for i in range(0, len(joined), 16)]
                if merkle_root(digests) != root:
                    raise ValueError("a recipe does not match its root")
                left = sum(counts)
                for one, n in zip(digests, counts, strict=True):
                    left -= n
                    doc.append(d)
                    start.append(s)
                    digest.append(one)
                    after.append(4 * left)
            yield pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(start, pa.int64()), pa.array(digest, pa.binary()), pa.array(after, pa.int64())], ["doc_id", "start", "digest", "after"])

    def parts(batches):
        for batch in batches:
            crc = batch.column(2).to_numpy().astype(np.uint32)
            moved = shifted_crc(crc, batch.column(4).to_numpy()) if len(crc) else crc
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(moved.astype(np.int64)), batch.column(3)], ["doc_id", "start", "moved", "n"])

    chunk = _chunks(spark, folder).mapInArrow(sums, "digest binary, crc bigint, n bigint")
    step = _recipes(spark, folder).select("doc_id", "start", "digests", "counts", "root").mapInArrow(steps, "doc_id bigint, start bigint, digest binary, after bigint")
    joint = step.join(chunk, "digest", "left").select("doc_id", "start", F.coalesce("crc", F.raise_error(F.lit("a chunk is missing"))).cast("long").alias("crc"), "n", "after")
    return joint.mapInArrow(parts, "doc_id bigint, start bigint, moved bigint, n bigint").groupBy("doc_id", "start").agg(F.sum("n").alias("n_tokens"), F.bit_xor("moved").alias("ids_crc32"))


def read_documents(spark: SparkSession, folder: str, wanted: DataFrame | None = None) -> DataFrame:
    """(doc_id, start, ids as little-endian unsigned 32-bit binary) of the wanted ids (column doc_id), or of all."""
    width = next(iter(spark.read.parquet(f"{folder}/manifest").select("width").limit(1).collect()), [2])[0]
    recipes = _recipes(spark, folder)
    if wanted is not None:
        recipes = recipes.join(wanted.select("doc_id").distinct(), "doc_id", "left_semi")
    digests = F.transform(F.sequence(F.lit(0), F.size("counts") - 1), lambda i: F.substring(F.col("digests"), i * 16 + 1, F.lit(16)))
    step = recipes.select("doc_id", "start", F.posexplode(digests).alias("k", "digest")).join(_chunks(spark, folder), "digest")
    whole = step.groupBy("doc_id", "start").agg(F.sort_array(F.collect_list(F.struct("k", "payload"))).alias("chunks"))

    def join(batches):
        for batch in batches:
            ids = [np.frombuffer(b"".join(c["payload"] for c in row), "<u2" if width == 2 else "<u4").astype("<u4").tobytes() for row in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(ids, pa.binary())], ["doc_id", "start", "ids"])

    return whole.mapInArrow(join, "doc_id bigint, start bigint, ids binary")
