"""Benchmark decontamination by an FM-index per training shard.

Words (lower-cased ASCII, digits, non-ASCII runs) are the symbols. A shard of
whole documents becomes a suffix order, its Burrows-Wheeler sequence goes into a
wavelet matrix, and all test windows are searched backward at once through its
ranks. Occurrences are located by sampled suffix positions and merged into
removal spans.

The index's alphabet is the vocabulary of the test phrases: a run of other words
is one separator, which no phrase contains, and separators are unique symbols in
text order, so comparisons end there and the order is a true suffix order.

The test phrases are broadcast in blocks of at most ``BLOCK_WORDS`` words; more
phrases mean more passes, never a larger broadcast.

Defined results: null or empty text has no words (n_words 0, not contaminated);
phrases that are null or without words never occur; a phrase of fewer than
``window`` words is one window; repeated rows come back each; other columns are
ignored; an empty table or benchmark gives no hits.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from dyadic.llm import wordarrays
from dyadic.llm.common import free_names, row_blocks, utf8_buffer

WINDOW = 13
SAMPLE = 8
SHARD_BYTES = 4 << 20
BLOCK_WORDS = 2_000_000


class WaveletMatrix:
    """Ranks and symbols of an integer sequence, one bit plane per level."""

    def __init__(self, values: np.ndarray, levels: int):
        self.levels, self.size = levels, len(values)
        self.ones, self.zeros = [], []
        for level in range(levels - 1, -1, -1):
            bit = (values >> level) & 1
            ones = np.zeros(len(values) + 1, np.int32)
            np.cumsum(bit, out=ones[1:])
            self.ones.append(ones)
            self.zeros.append(len(values) - int(ones[-1]))
            bit = bit.astype(bool)
            values = np.concatenate([values[~bit], values[bit]])

    def rank(self, symbols: np.ndarray, places: np.ndarray) -> np.ndarray:
        """How often each symbol stands before each place."""
        low, high = np.zeros(len(places), np.int64), places.astype(np.int64)
        for k in range(self.levels):
            ones, zeros = self.ones[k], self.zeros[k]
            bit = (symbols >> (self.levels - 1 - k)) & 1 == 1
            a, b = ones[low], ones[high]
            low, high = np.where(bit, zeros + a, low - a), np.where(bit, zeros + b, high - b)
        return high - low

    def access(self, places: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The symbols at the places, and their ranks there."""
        low, at = np.zeros(len(places), np.int64), places.astype(np.int64)
        symbols = np.zeros(len(places), np.int64)
        for k in range(self.levels):
            ones, zeros = self.ones[k], self.zeros[k]
            bit = ones[at + 1] > ones[at]
            symbols = symbols * 2 + bit
            a, b = ones[low], ones[at]
            low, at = np.where(bit, zeros + a, low - a), np.where(bit, zeros + b, at - b)
        return symbols, at - low


def suffix_order(seq: np.ndarray, top: int) -> np.ndarray:
    """Suffix positions in order; 0 is a separator, unique and smaller the earlier it stands; the last symbol is one."""
    n = len(seq)
    bits = max(1, int(top).bit_length())
    depth = max(1, 63 // bits)
    key = np.zeros(n, np.uint64)
    going = np.ones(n, bool)
    padded = np.concatenate([seq, np.zeros(depth, seq.dtype)]).astype(np.uint64)
    for k in range(depth):  # symbols up to and with the first separator; then zeros
        column = padded[k : k + n]
        key = (key << np.uint64(bits)) | np.where(going, column, np.uint64(0))
        going &= column != 0
    order = np.argsort(key, kind="stable")
    ordered = key[order]
    head = np.ones(n, bool)
    head[1:] = ordered[1:] != ordered[:-1]
    del key, ordered
    settled = ~going[order]  # ends at a separator: equal ones stand in text order already
    rank = np.empty(n, np.int64)
    group = np.maximum.accumulate(np.where(head, np.arange(n), 0))
    rank[order] = np.where(settled, np.arange(n), group)
    alone = head & np.append(head[1:], True)
    open_at = np.flatnonzero(~settled & ~alone)
    while len(open_at):
        place = order[open_at]
        first, second = rank[place], rank[place + depth]
        turn = np.lexsort((place, second, first))
        place, first, second = place[turn], first[turn], second[turn]
        order[open_at] = place
        new = np.ones(len(place), bool)
        new[1:] = (first[1:] != first[:-1]) | (second[1:] != second[:-1])
        group = np.maximum.accumulate(np.where(new, open_at, 0))
        rank[place] = group
        lone = new & np.append(new[1:], True)
        open_at = open_at[~lone]
        depth *= 2
    return order


class FMIndex:
    """Backward search and location over one symbol sequence (0 separates)."""

    def __init__(self, seq: np.ndarray, top: int, sample: int = SAMPLE):
        order = suffix_order(seq, top)
        before = seq[order - 1]  # of the first suffix: the last symbol, a separator
        self.bwt = WaveletMatrix(before, max(1, int(top).bit_length()))
        self.first = np.concatenate([[0], np.cumsum(np.bincount(seq, minlength=top + 1))])
        marked = (order % sample == 0) | (before == 0)
        self.marks = np.concatenate([[0], np.cumsum(marked)]).astype(np.int64)
        self.samples = order[marked].astype(np.int64)
        self.size = len(seq)

    def search(self, patterns: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Row intervals of patterns (left-aligned rows, symbols over 0)."""
        low, high = np.zeros(len(patterns), np.int64), np.full(len(patterns), self.size, np.int64)
        for step in range(patterns.shape[1] if len(patterns) else 0):
            live = np.flatnonzero((high > low) & (lengths > step))
            if not len(live):
                break
            symbol = patterns[live, lengths[live] - 1 - step]
            low[live] = self.first[symbol] + self.bwt.rank(symbol, low[live])
            high[live] = self.first[symbol] + self.bwt.rank(symbol, high[live])
        return low, np.maximum(low, high)

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Text positions of rows: walks back to the nearest sampled suffix."""
        at, walked, found = rows.astype(np.int64), np.zeros(len(rows), np.int64), np.full(len(rows), -1, np.int64)
        open_at = np.arange(len(rows))
        while len(open_at):
            here = at[open_at]
            marked = self.marks[here + 1] > self.marks[here]
            done = open_at[marked]
            found[done] = self.samples[self.marks[at[done]]] + walked[done]
            open_at = open_at[~marked]
            symbol, rank = self.bwt.access(at[open_at])
            at[open_at] = self.first[symbol] + rank
            walked[open_at] += 1
        return found


class Phrases:
    """Test phrases cut into windows over their own vocabulary."""

    def __init__(self, items: list[tuple[object, str | None]], window: int = WINDOW):
        texts = pa.array([t or "" for _, t in items], pa.string())
        raw, offsets = utf8_buffer(texts)
        _, _, hashes, before = wordarrays.words(raw, offsets)
        self.vocabulary, symbols = np.unique(hashes, return_inverse=True)
        rows, lengths, owners = [], [], []
        for k in range(len(items)):
            word = symbols[before[k] : before[k + 1]] + 1
            if not len(word):
                continue
            n = min(window, len(word))
            cut = np.lib.stride_tricks.sliding_window_view(word, n)
            rows.append(np.pad(cut, ((0, 0), (0, window - n))))
            lengths.append(np.full(len(cut), n))
            owners.append(np.full(len(cut), k))
        self.ids = [str(i) for i, _ in items]
        self.patterns = np.concatenate(rows).astype(np.int64) if rows else np.zeros((0, window), np.int64)
        self.lengths = np.concatenate(lengths).astype(np.int64) if rows else np.zeros(0, np.int64)
        self.owners = np.concatenate(owners).astype(np.int64) if rows else np.zeros(0, np.int64)

    def symbols(self, hashes: np.ndarray) -> np.ndarray:
        if not len(self.vocabulary):
            return np.zeros(len(hashes), np.int64)
        at = np.minimum(np.searchsorted(self.vocabulary, hashes), len(self.vocabulary) - 1)
        return np.where(self.vocabulary[at] == hashes, at + 1, 0)


def shard_hits(raw: np.ndarray, offsets: np.ndarray, phrases: Phrases):
    """For a shard: words per document, merged hit runs (document, first byte, end byte, words), and (document, item) pairs."""
    starts, ends, hashes, before = wordarrays.words(raw, offsets)
    n_docs = len(offsets) - 1
    n_words = np.diff(before)
    nothing = (n_words, np.zeros((0, 4), np.int64), np.zeros((0, 2), np.int64))
    symbol = phrases.symbols(hashes)
    known = np.flatnonzero(symbol)
    if not len(known) or not len(phrases.patterns):
        return nothing
    doc = np.repeat(np.arange(n_docs), n_words)
    breaks = np.ones(len(known), bool)
    breaks[1:] = (np.diff(known) > 1) | (doc[known[1:]] != doc[known[:-1]])
    at = np.arange(len(known)) + np.cumsum(breaks)
    seq = np.zeros(int(at[-1]) + 2, np.int64)
    seq[at] = symbol[known]
    word_of = np.zeros(len(seq), np.int64)
    word_of[at] = known
    index = FMIndex(seq, len(phrases.vocabulary))
    low, high = index.search(phrases.patterns, phrases.lengths)
    count = high - low
    window = np.repeat(np.arange(len(count)), count)
    if not len(window):
        return nothing
    rows = np.arange(len(window)) - np.repeat(np.cumsum(count) - count, count) + low[window]
    word = word_of[index.locate(rows)]
    edge = np.zeros(len(starts) + 1, np.int64)
    np.add.at(edge, word, 1)
    np.add.at(edge, word + phrases.lengths[window], -1)
    hit = np.cumsum(edge[:-1]) > 0
    begin = hit.copy()
    begin[1:] &= ~hit[:-1] | (doc[1:] != doc[:-1])
    finish = hit.copy()
    finish[:-1] &= ~hit[1:] | (doc[1:] != doc[:-1])
    first, last = np.flatnonzero(begin), np.flatnonzero(finish)
    owner = doc[first]
    spans = np.stack([owner, starts[first] - offsets[owner], ends[last] - offsets[owner], last - first + 1], axis=1)
    pairs = np.unique(np.stack([doc[word], phrases.owners[window]], axis=1), axis=0)
    return n_words, spans, pairs


SPANS = "array<struct<first_byte:bigint,end_byte:bigint,words:bigint>>"


def _scan(docs: DataFrame, phrases: Phrases, shard_bytes: int) -> DataFrame:
    """All columns with n_words, spans and items of one block of phrases."""
    names = [*docs.columns, "n_words", "spans", "items"]
    fields = [*docs.schema.fields, T.StructField("n_words", T.LongType()), T.StructField("spans", T._parse_datatype_string(SPANS)), T.StructField("items", T.ArrayType(T.StringType()))]
    span_type = pa.list_(pa.struct([("first_byte", pa.int64()), ("end_byte", pa.int64()), ("words", pa.int64())]))
    shipped = docs.sparkSession.sparkContext.broadcast(phrases)

    def run(batches):
        tests = shipped.value
        for block in row_blocks(batches, "text", shard_bytes):
            raw, offsets = utf8_buffer(block.column(block.schema.get_field_index("text")))
            n_words, spans, pairs = shard_hits(raw, offsets, tests)
            docs_at = np.arange(len(offsets))
            cut = np.searchsorted(spans[:, 0], docs_at)
            rows = pa.StructArray.from_arrays([pa.array(spans[:, k]) for k in (1, 2, 3)], ["first_byte", "end_byte", "words"])
            listed = pa.ListArray.from_arrays(pa.array(cut, pa.int32()), rows).cast(span_type)
            cut = np.searchsorted(pairs[:, 0], docs_at)
            items = pa.ListArray.from_arrays(pa.array(cut, pa.int32()), pa.array([tests.ids[k] for k in pairs[:, 1].tolist()], pa.string()))
            yield pa.RecordBatch.from_arrays([*block.columns, pa.array(n_words, pa.int64()), listed, items], names)

    return docs.mapInArrow(run, T.StructType(fields))


def find_phrases(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, shard_bytes: int = SHARD_BYTES, block_words: int = BLOCK_WORDS) -> DataFrame:
    """All columns of ``docs`` with n_words, n_hit, items (sorted ids as strings), spans and contaminated.

    Columns of these names in ``docs`` are replaced.
    """
    added = {"n_words", "n_hit", "items", "spans", "contaminated"}
    docs = docs.select(*(c for c in docs.columns if c not in added))
    size = benchmark.select(F.sum(F.length("text")).alias("n")).first()["n"] or 0
    blocks = max(1, -(-size // (2 * block_words)))  # a word takes at least a letter and a gap
    parts = []
    for k in range(blocks):
        rows = benchmark.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == k) if blocks > 1 else benchmark
        found = [(r["item_id"], r["text"]) for r in rows.select("item_id", "text").toLocalIterator()]
        parts.append(_scan(docs, Phrases(found, window), shard_bytes))
    if blocks == 1:
        out = parts[0]
    else:
        out = _merged(docs, parts)
    out = out.withColumn("n_hit", F.aggregate("spans", F.lit(0).cast("long"), lambda a, x: a + x["words"]))
    return out.withColumn("items", F.array_sort("items")).withColumn("contaminated", (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words")))


def _merged(docs: DataFrame, parts: list[DataFrame]) -> DataFrame:
    """Blocks of phrases together: only rows with hits meet, keyed by id and text hash; spans are merged by bytes, words counted anew."""
    hits = None
    for part in parts:
        part = part.where(F.size("items") > 0).select("doc_id", F.xxhash64("text").alias("tag"), "spans", "items", "text")
        hits = part if hits is None else hits.union(part)
    grouped = hits.groupBy("doc_id", "tag").agg(F.flatten(F.collect_list(F.transform("spans", lambda x: F.struct(x["first_byte"].alias("a"), x["end_byte"].alias("b"))))).alias("spans"), F.array_distinct(F.flatten(F.collect_list("items"))).alias("items"), F.first("text").alias("text"))
    types = pa.list_(pa.struct([(c, pa.int64()) for c in ("first_byte", "end_byte", "words")]))

    def unite(batches):
        for batch in batches:
            out = []
            for spans, text in zip(batch.column(2).to_pylist(), batch.column(4), strict=True):
                data, merged = np.frombuffer(text.as_buffer(), np.uint8), []
                for a, b in sorted((x["a"], x["b"]) for x in spans):
                    if merged and a < merged[-1][1]:
                        merged[-1][1] = max(merged[-1][1], b)
                    else:
                        merged.append([a, b])
                out.append([(a, b, len(wordarrays.words(data[a:b], np.array([0, b - a]))[0])) for a, b in merged])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out, types), batch.column(3)], ["doc_id", "tag", "spans", "items"])

    base = parts[0]
    doc, tag, all_spans, all_items = free_names(base.columns, "doc_of", "tag_of", "all_spans", "all_items")
    kind = base.schema["doc_id"].dataType.simpleString()
    joint = grouped.mapInArrow(unite, f"doc_id {kind}, tag bigint, spans {SPANS}, items array<string>").toDF(doc, tag, all_spans, all_items).hint("shuffle_hash")
    out = base.join(joint, F.col("doc_id").eqNullSafe(F.col(doc)) & (F.xxhash64("text") == F.col(tag)), "left")
    return out.select(*(F.col(f"`{c}`") for c in base.columns if c not in ("spans", "items")), F.coalesce(all_spans, F.array().cast(SPANS)).alias("spans"), F.coalesce(all_items, F.array().cast("array<string>")).alias("items"))


def remove_spans(text: str, spans: list[tuple[int, int]]) -> str:
    """A text without the given byte ranges."""
    data, out, at = text.encode(), [], 0
    for first, end in spans:
        out.append(data[at:first])
        at = end
    return b"".join([*out, data[at:]]).decode()


def items_digest(items: list[str]) -> str:
    return hashlib.sha256(",".join(sorted(items)).encode()).hexdigest()
