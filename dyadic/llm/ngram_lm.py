"""Language-model scores by stupid back-off over counts of the whole corpus.

Relational in blocks: the documents are first written as blocks of whole rows. Each
block is exploded into the hashes of its n-grams of all orders, counted within the
block and cut by the leading hash bits into partitions. In each partition the blocks'
rows are summed into that partition of the count table, which is joined back to every
block's n-grams; the block then sums the scores of its documents. ``count_table`` gives
the table itself, and documents can be scored by a table made before, through a
join on the partitions. N-grams travel as sorted arrays of hashes, four to five bytes
each, instead of a row each (42 bits besides those of the partition: two of a corpus'
n-grams share them with about 1 in a million, 1 in 100,000 at 100 TB); frequent n-grams
are one entry a block, so no key is hot. Nothing is pruned, capped or sampled.

Rows that travel are blocks times partitions. Both are sized by the corpus, the least
sizes until 150 GB and its square root from there on, so that such a row holds some
hundred n-grams at least: rows and bytes grow with the corpus, a task's memory with
the root (about 100 MB of text in a block, 200 in a partition at 100 TB).

The score of a word after its context of up to ``order - 1`` words is the n-gram's
count over its context's, times ``ALPHA`` for every word of context given up; a
word never seen counts as seen once. By default a document's own occurrences are
taken off all counts, else every text would predict itself.

All steps start from the written blocks: a lost executor's tasks read the same blocks
again, whatever the order of the source's rows.

Defined results: null or empty texts and texts without words have n_words 0 and a
null mean score; repeated rows come back each and support each other; rows with a
null id come back too; other columns are ignored; an empty table gives an empty
result.
"""

from __future__ import annotations

import math
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadic.llm import wordarrays
from dyadic.llm.common import fresh_folder, gathered_blocks, remove_folder, utf8_buffer, written

ORDER = 3
ALPHA = 0.4
#: Least text bytes of a block, and of a partition of the hashes; the least number of partitions.
BLOCK_BYTES, PARTITION_BYTES = 4 << 20, 8 << 20
LEAST_PARTITIONS = 64
#: Text bytes of the corpus for each row of a block and a partition: some hundred n-grams.
ROW_BYTES = 240
#: Hash bits kept besides those of the partition.
KEPT_BITS = 42


def gram_places(hashes: np.ndarray, before: np.ndarray, order: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each order: places of last words, and hashes of the n-grams that end there."""
    doc = np.repeat(np.arange(len(before) - 1), np.diff(before))
    nth = np.arange(len(hashes)) - before[:-1][doc]
    out, place, value = [], np.arange(len(hashes)), wordarrays.mixed(hashes)
    out.append((place, value))
    for k in range(1, order):
        full = np.zeros(len(hashes), np.uint64)
        full[place] = value
        place = place[nth[place] >= k]
        value = wordarrays.mixed(full[place - 1] * np.uint64(0xD6E8FEB86659FD93) + hashes[place] + np.uint64(k))
        out.append((place, value))
    return out


def sizes_for(size: int) -> tuple[int, int]:
    """Text bytes of a block and of a partition for a corpus of ``size`` bytes: their numbers multiplied are at most size / ``ROW_BYTES``, or both are the least."""
    factor = max(1.0, math.sqrt(ROW_BYTES * size / (BLOCK_BYTES * PARTITION_BYTES)))
    return int(BLOCK_BYTES * factor), int(PARTITION_BYTES * factor)


def partition_bits(size: int) -> int:
    return max(LEAST_PARTITIONS - 1, size // sizes_for(size)[1]).bit_length()


def _dropped(bits: int) -> int:
    return max(0, 64 - bits - KEPT_BITS)


def kept_bits(keys: np.ndarray, bits: int) -> np.ndarray:
    """Keys without the low bits that do not travel: 42 bits are kept besides the partition's, all 64 from 2^22 partitions on."""
    low = np.uint64(_dropped(bits))
    return keys >> low << low


def pack_hashes(keys: np.ndarray, bits: int) -> bytes:
    """Sorted kept keys that share ``bits`` leading bits: sizes of cells by the next bits, some six keys each, then the rest in whole bytes."""
    low = _dropped(bits)
    cell_bits = max(0, min(len(keys).bit_length() - 3, 40, 56 - bits))
    rest_bits = 64 - bits - low - cell_bits
    shift = np.uint64(low + rest_bits)
    cell = (keys >> shift) & np.uint64((1 << cell_bits) - 1)
    sizes = np.bincount(cell.astype(np.int64), minlength=1 << cell_bits)
    kind = next(k for k in ("<u1", "<u2", "<u4") if sizes.max() < 1 << 8 * int(k[2]))
    width = -(-rest_bits // 8)
    rest = (keys >> np.uint64(low)) & np.uint64((1 << rest_bits) - 1)
    return bytes([cell_bits, width, int(kind[2])]) + sizes.astype(kind).tobytes() + rest.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].tobytes()


def unpack_hashes(data: bytes, part: int, bits: int) -> np.ndarray:
    cell_bits, width, size = data[:3]
    sizes = np.frombuffer(data, f"<u{size}", 1 << cell_bits, 3).astype(np.int64)
    n = int(sizes.sum())
    full = np.zeros((n, 8), np.uint8)
    full[:, :width] = np.frombuffer(data, np.uint8, offset=3 + (size << cell_bits)).reshape(n, width)
    keys = full.view("<u8").ravel().astype(np.uint64) << np.uint64(_dropped(bits))
    keys |= np.repeat(np.arange(1 << cell_bits, dtype=np.uint64), sizes) << np.uint64(64 - bits - cell_bits)
    return keys | np.uint64(part) << np.uint64(64 - bits)


def _packers(made: list = []):  # noqa: B006
    if not made:
        import zstandard

        made += [zstandard.ZstdCompressor(level=1), zstandard.ZstdDecompressor(), zstandard.ZstdCompressor(level=6)]
    return made


def pack_counts(counts: np.ndarray) -> bytes:
    """Counts as byte planes, as many as the greatest needs, compressed."""
    width = max(1, -(-int(counts.max(initial=0)).bit_length() // 8))
    planes = counts.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T.tobytes()
    return bytes([width]) + _packers()[0].compress(planes)


def unpack_counts(data: bytes) -> np.ndarray:
    planes = np.frombuffer(_packers()[1].decompress(data[1:]), np.uint8).reshape(data[0], -1)
    full = np.zeros((planes.shape[1], 8), np.uint8)
    full[:, : data[0]] = planes.T
    return full.view("<u8").ravel().astype(np.int64)


_TEXTS = "block binary, words bigint, bytes bigint, texts binary"
_RUNS = "part int, block binary, hashes binary, counts binary"
_ANSWERS = "block binary, part int, counts binary"
_SCORES = "doc_id bigint, n_words bigint, log_score double, mean_log_score double"


def write_blocks(docs: DataFrame, folder: str, size: int) -> DataFrame:
    """(block, words, bytes, texts): blocks of whole rows, compressed, in the shared folder."""
    edge = sizes_for(size)[0]

    def run(batches):
        for block in gathered_blocks(batches, "text", edge):
            raw, offsets = utf8_buffer(block.column(1))
            words = len(wordarrays.words(raw, offsets)[0])
            with pa.BufferOutputStream() as sink:
                with pa.ipc.new_stream(sink, block.schema) as writer:
                    writer.write_batch(block)
                data = _packers()[2].compress(sink.getvalue())
            yield pa.RecordBatch.from_arrays([pa.array([uuid.uuid4().bytes], pa.binary()), pa.array([words], pa.int64()), pa.array([len(raw)], pa.int64()), pa.array([data], pa.binary())], ["block", "words", "bytes", "texts"])

    return written(docs.select(F.col("doc_id").cast("bigint"), "text").mapInArrow(run, _TEXTS), f"{folder}/blocks")


def _read_block(data: bytes):
    block = pa.ipc.open_stream(_packers()[1].decompress(data)).read_next_batch()
    raw, offsets = utf8_buffer(block.column(1))
    _, _, hashes, before = wordarrays.words(raw, offsets)
    return block, hashes, before


def _grams(hashes: np.ndarray, before: np.ndarray, order: int):
    grams = gram_places(hashes, before, order)
    return grams, np.concatenate([v for _, v in grams])


def explode_grams(blocks: DataFrame, bits: int, order: int) -> DataFrame:
    """(part, block, hashes, counts): each block's distinct n-grams by partition of their hashes."""

    def run(batches):
        for batch in batches:
            for name, data in zip(batch.column(0), batch.column(1), strict=True):
                _, hashes, before = _read_block(data.as_buffer())
                distinct, counts = np.unique(kept_bits(_grams(hashes, before, order)[1], bits), return_counts=True)
                parts = (distinct >> np.uint64(64 - bits)).astype(np.int64)
                cut = np.append(np.flatnonzero(np.diff(parts, prepend=-1)), len(parts)).tolist()
                spans = list(zip(cut[:-1], cut[1:], strict=True))
                yield pa.RecordBatch.from_arrays([
                    pa.array([int(parts[a]) for a, _ in spans], pa.int32()),
                    pa.array([name.as_py()] * len(spans), pa.binary()),
                    pa.array([pack_hashes(distinct[a:b], bits) for a, b in spans], pa.binary()),
                    pa.array([pack_counts(counts[a:b]) for a, b in spans], pa.binary()),
                ], ["part", "block", "hashes", "counts"])

    return blocks.select("block", "texts").mapInArrow(run, _RUNS)


def _summed(table: pa.Table, part: int, bits: int):
    """Distinct hashes of a partition's rows, their summed counts, each row's hashes as places among them, and the rows' lengths."""
    lists = [unpack_hashes(h.as_py(), part, bits) for h in table.column("hashes")]
    distinct, back = np.unique(np.concatenate(lists), return_inverse=True)
    total = np.zeros(len(distinct), np.int64)
    np.add.at(total, back, np.concatenate([unpack_counts(c.as_py()) for c in table.column("counts")]))
    return distinct, total, back, [len(x) for x in lists]


def _answers(table: pa.Table, counts: list[np.ndarray]) -> pa.Table:
    return pa.table({"block": table.column("block"), "part": table.column("part"), "counts": pa.array([pack_counts(c) for c in counts], pa.binary())})


def count_table(docs: DataFrame, order: int = ORDER) -> DataFrame:
    """(part, hashes, counts, bits, words): the n-gram counts of the corpus, a row for each partition of the hashes."""
    size = docs.agg(F.sum(F.octet_length("text")).alias("n")).first()["n"] or 0
    bits = partition_bits(size)
    folder = fresh_folder(docs.sparkSession, "gram-counts")
    blocks = write_blocks(docs, folder, size)

    def add(key, table):
        distinct, total, _, _ = _summed(table, key[0].as_py(), bits)
        return pa.table({"part": pa.array([key[0].as_py()], pa.int32()), "hashes": pa.array([pack_hashes(distinct, bits)], pa.binary()), "counts": pa.array([pack_counts(total)], pa.binary())})

    rows = explode_grams(blocks, bits, order).groupBy("part").applyInArrow(add, "part int, hashes binary, counts binary")
    words = blocks.agg(F.sum("words").alias("n")).first()["n"] or 0
    out = written(rows.select("*", F.lit(bits).alias("bits"), F.lit(words).cast("bigint").alias("words")), fresh_folder(docs.sparkSession, "count-table"))
    remove_folder(docs.sparkSession, folder)
    return out


def score_documents(docs: DataFrame, order: int = ORDER, alpha: float = ALPHA, exclude_self: bool = True, counts: DataFrame | None = None) -> DataFrame:
    """(doc_id, n_words, log_score, mean_log_score) of every row, in natural logarithms.

    With ``counts`` (a table of :func:`count_table` of the same order) the documents are scored by that
    table, as strangers to it, whatever ``exclude_self`` says.
    """
    spark = docs.sparkSession
    size = docs.agg(F.sum(F.octet_length("text")).alias("n")).first()["n"] or 0
    folder = fresh_folder(spark, "backoff")
    blocks = write_blocks(docs, folder, size)
    if counts is None:
        bits = partition_bits(size)
        corpus = blocks.agg(F.sum("words").alias("n")).first()["n"] or 0
    else:
        head = counts.select("bits", "words").first()
        bits, corpus = head or (partition_bits(0), 0)
        exclude_self = False

    def count_and_join(key, table):
        _, total, back, sizes = _summed(table, key[0].as_py(), bits)
        joined = total[back]
        return _answers(table, np.split(joined, np.cumsum(sizes)[:-1]))

    def look_up(key, table, known):
        part = key[0].as_py()
        lists = [unpack_hashes(h.as_py(), part, bits) for h in table.column("hashes")]
        if not lists:
            return _answers(table, [])
        if not known.num_rows:
            return _answers(table, [np.zeros(len(x), np.int64) for x in lists])
        there, total = unpack_hashes(known.column("hashes")[0].as_py(), part, bits), unpack_counts(known.column("counts")[0].as_py())
        place = [np.minimum(np.searchsorted(there, x), len(there) - 1) for x in lists]
        return _answers(table, [np.where(there[k] == x, total[k], 0) for k, x in zip(place, lists, strict=True)])

    def score(key, table):
        part = table.column("part").to_pylist()
        data = table.column("counts")
        answers = {p: k for k, p in enumerate(part) if p >= 0}
        out = []
        for k in (k for k, p in enumerate(part) if p < 0):
            block, hashes, before = _read_block(data[k].as_py())
            grams, every = _grams(hashes, before, order)
            distinct, back = np.unique(kept_bits(every, bits), return_inverse=True)
            del every
            known = [unpack_counts(data[answers[p]].as_py()) for p in sorted(answers)]
            total = np.concatenate(known) if known else np.zeros(0, np.int64)
            if len(total) != len(distinct):
                raise ValueError("a block's n-grams were not all answered")
            n = np.diff(before)
            sums = document_scores(grams, total[back], before, len(hashes), corpus, alpha, exclude_self)
            mean = pa.array(sums / np.maximum(n, 1), mask=n == 0)
            out.append(pa.table({"doc_id": block.column(0), "n_words": pa.array(n, pa.int64()), "log_score": pa.array(sums), "mean_log_score": mean}))
        return pa.concat_tables(out)

    runs = explode_grams(blocks, bits, order).groupBy("part")
    answered = runs.applyInArrow(count_and_join, _ANSWERS) if counts is None else runs.cogroup(counts.select("part", "hashes", "counts").groupBy("part")).applyInArrow(look_up, _ANSWERS)
    stored = blocks.select("block", F.lit(-1).alias("part"), F.col("texts").alias("counts"))
    out = written(answered.union(stored).groupBy("block").applyInArrow(score, _SCORES), fresh_folder(spark, "scores"))
    remove_folder(spark, folder)
    return out


def document_scores(grams, counts: np.ndarray, before: np.ndarray, n_words: int, corpus: int, alpha: float, exclude_self: bool) -> np.ndarray:
    """Sums of the words' log scores by document; ``counts`` are the corpus counts of all orders' n-grams in turn."""
    n_docs = len(before) - 1
    doc = np.repeat(np.arange(n_docs), np.diff(before))
    own = np.zeros(len(counts), np.int64)
    if exclude_self:
        at = 0
        for place, value in grams:
            _, back, n = np.unique(value ^ wordarrays.mixed(doc[place].astype(np.uint64) + np.uint64(77)), return_inverse=True, return_counts=True)
            own[at : at + len(place)] = n[back]
            at += len(place)
    left = counts - own
    corpus_left = corpus - (np.diff(before)[doc] if exclude_self else 0)
    by_order, at = [], 0
    for place, _ in grams:
        row = np.zeros(n_words, np.int64)
        row[place] = left[at : at + len(place)]
        by_order.append(row)
        at += len(place)
    first = before[:-1][doc]
    nth = np.arange(n_words) - first
    longest = np.minimum(nth, len(grams) - 1)
    score = np.log(np.maximum(by_order[0], 1) / np.maximum(corpus_left, 1)) if n_words else np.zeros(0)
    used = np.zeros(n_words, np.int64)
    for k in range(1, len(grams)):
        context = np.concatenate([[0], by_order[k - 1][:-1]]) if n_words else by_order[k - 1]
        seen = (by_order[k] > 0) & (nth >= k)
        score[seen] = np.log(by_order[k][seen] / context[seen])
        used[seen] = k
    score = score + np.log(alpha) * (longest - used)
    total = np.concatenate([[0.0], np.cumsum(score)])
    return total[before[1:]] - total[before[:-1]]
