"""Byte-level BPE encoding and decoding with a two-tier look-up.

Tier one: a minimal perfect hash over the vocabulary's byte strings resolves
pre-tokens that are tokens as a whole; the bytes in the slot are compared with the
pre-token's. Tier two, for the misses: the bytes are a linked list, and a binary heap
gives the pair of least rank. A further memo keeps whole pre-tokens met before by the
worker.

Defined results: null or empty text has no ids; invalid ids in decoding raise;
repeated rows come back each; other columns are ignored; an empty table gives an
empty result.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadic.llm import wordarrays
from dyadic.llm.common import map_blocks
from dyadic.llm.pretokens import Encoder, of_this_run, text_list

BLOCK_BYTES = 1 << 20


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f)}


def byte_hashes(items: list[bytes]) -> np.ndarray:
    sizes = np.fromiter(map(len, items), np.int64, len(items))
    ends = np.cumsum(sizes)
    values = np.frombuffer(b"".join(items), np.uint8)
    return wordarrays.span_hashes(wordarrays._BYTE[values], ends - sizes, ends)


class PerfectHash:
    """Minimal perfect hash of distinct 64-bit keys by displaced buckets: n keys fill exactly n slots."""

    def __init__(self, keys: np.ndarray):
        self.n = len(keys)
        self.buckets = max(1, self.n // 4)
        bucket = self._bucket(keys)
        turn = np.argsort(bucket, kind="stable")
        sizes = np.bincount(bucket, minlength=self.buckets)
        firsts = np.cumsum(sizes) - sizes
        self.shift = np.zeros(self.buckets, np.uint64)
        taken = np.zeros(self.n, bool)
        singles = []
        for b in np.argsort(-sizes, kind="stable").tolist():
            if sizes[b] == 0:
                break
            mine = keys[turn[firsts[b] : firsts[b] + sizes[b]]]
            if sizes[b] == 1:
                singles.append((b, mine))
                continue
            seed = 1
            while True:
                tries = np.arange(seed, seed + 64, dtype=np.uint64)
                slots = self._slot(mine[None, :], tries[:, None])
                fits = ~taken[slots].any(axis=1)
                for k in np.flatnonzero(fits).tolist():
                    if len(set(slots[k].tolist())) == len(mine):
                        break
                else:
                    seed += 64
                    continue
                self.shift[b] = tries[k]
                taken[slots[k]] = True
                break
        free = np.flatnonzero(~taken)
        self.direct = np.full(self.buckets, -1, np.int64)
        for slot, (b, _) in zip(free.tolist(), singles, strict=True):  # a bucket of one key keeps its slot
            self.direct[b] = slot

    def _bucket(self, keys: np.ndarray) -> np.ndarray:
        return ((keys >> np.uint64(32)) % np.uint64(self.buckets)).astype(np.int64)

    def _slot(self, keys: np.ndarray, seed: np.ndarray) -> np.ndarray:
        return (wordarrays.mixed(keys ^ (seed * np.uint64(0x9E3779B97F4A7C15))) % np.uint64(self.n)).astype(np.int64)

    def slots(self, keys: np.ndarray) -> np.ndarray:
        bucket = self._bucket(keys)
        direct = self.direct[bucket]
        return np.where(direct >= 0, direct, self._slot(keys, self.shift[bucket]))


class Vocabulary:
    """Ranks, and their perfect hash with the token in each slot."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        tokens = list(ranks)
        keys = byte_hashes(tokens)
        self.hash = PerfectHash(keys)
        slots = self.hash.slots(keys)
        self.rank_at = np.zeros(len(tokens), np.int64)
        self.rank_at[slots] = list(ranks.values())
        self.rank_at = self.rank_at.tolist()
        self.token_at: list[bytes] = [b""] * len(tokens)
        for slot, token in zip(slots.tolist(), tokens, strict=True):
            self.token_at[slot] = token

    def by_heap(self, data: bytes) -> list[int]:
        """Merges of one pre-token: linked bytes and a heap of (rank, place)."""
        n = len(data)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        token, ranks = [data[i : i + 1] for i in range(n)], self.ranks
        heap = [(r, i, 1, 1) for i in range(n - 1) if (r := ranks.get(token[i] + token[i + 1])) is not None]
        heapq.heapify(heap)
        while heap:
            rank, i, a, b = heapq.heappop(heap)
            j = after[i]
            if token[i] is None or j >= n or len(token[i]) != a or len(token[j]) != b:
                continue
            token[i] += token[j]
            token[j] = None
            after[i] = after[j]
            if after[i] < n:
                before[after[i]] = i
                k = after[i]
                if (r := ranks.get(token[i] + token[k])) is not None:
                    heapq.heappush(heap, (r, i, len(token[i]), len(token[k])))
            if (h := before[i]) >= 0 and (r := ranks.get(token[h] + token[i])) is not None:
                heapq.heappush(heap, (r, h, len(token[h]), len(token[i])))
        return [ranks[t] for t in token if t is not None]

    def encode_words(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of pre-tokens end to end, and how many each has."""
        data = [w.encode() for w in words]
        slots = self.hash.slots(byte_hashes(data)).tolist()
        rank_at, token_at, out, counts = self.rank_at, self.token_at, [], np.ones(len(data), np.int64)
        for k, (slot, word) in enumerate(zip(slots, data, strict=True)):
            if token_at[slot] == word:
                out.append(rank_at[slot])
            else:
                ids = self.by_heap(word)
                counts[k] = len(ids)
                out.extend(ids)
        return np.array(out, np.uint32), counts


class Decoder:
    """Bytes of id sequences by one gather from the tokens laid end to end."""

    def __init__(self, ranks: dict[bytes, int]):
        top = max(ranks.values()) + 1
        tokens = [b""] * top
        for token, rank in ranks.items():
            tokens[rank] = token
        self.size = np.fromiter(map(len, tokens), np.int64, top)
        self.start = np.cumsum(self.size) - self.size
        self.data = np.frombuffer(b"".join(tokens), np.uint8)

    def decode(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bytes of all ids, and where each id's bytes end."""
        size = self.size[ids]
        if len(ids) and size.min() == 0:
            raise ValueError("an id is not in the vocabulary")
        total = np.cumsum(size)
        source = np.repeat(self.start[ids] - (total - size), size) + np.arange(total[-1] if len(total) else 0)
        return self.data[source], total


def encode_documents(docs: DataFrame, ranks_path: str) -> DataFrame:
    """(doc_id, ids as little-endian unsigned 32-bit binary, decoded as binary) of whole texts."""
    schema = "doc_id bigint, ids binary, decoded binary"
    run = uuid.uuid4().hex

    def coder():
        ranks = read_ranks(ranks_path)
        return Encoder(Vocabulary(ranks).encode_words), Decoder(ranks)

    def make():
        encoder, decoder = of_this_run(run, coder)

        def work(block):
            ids, cut = encoder.ids(text_list(block.column(1)))
            data, total = decoder.decode(ids)
            total = np.concatenate([[0], total])[cut]
            raw = ids.astype("<u4").tobytes()
            binary = lambda buffer, at: pa.Array.from_buffers(pa.binary(), len(at) - 1, [None, pa.py_buffer(at.astype(np.int32).tobytes()), pa.py_buffer(buffer)])
            return pa.RecordBatch.from_arrays([block.column(0).cast(pa.int64()), binary(raw, cut * 4), binary(data.tobytes(), total)], ["doc_id", "ids", "decoded"])

        return work

    return map_blocks(docs, ["doc_id", "text"], schema, make, max_bytes=BLOCK_BYTES)


def digests(encoded: DataFrame, *kept: str) -> DataFrame:
    """Counts and digests of encoded documents, after the columns that are kept beside them."""
    return encoded.select("doc_id", *kept, F.floor(F.octet_length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def sha256_of(ids: list[int]) -> str:
    return hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
