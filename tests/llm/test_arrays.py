"""Array kernels against plain Python, without Spark."""

import random
import re

import numpy as np
import pyarrow as pa
import pytest

from dyadic.llm import bpe, flac, fm_index, language_id, ngram_lm, order_minhash, pretokens, token_store, wordarrays
from dyadic.llm.common import utf8_buffer

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def lower(s):
    return re.sub("[A-Z]", lambda m: m[0].lower(), s)


def texts(seed, n, alphabet, longest=14):
    r = random.Random(seed)
    return ["".join(r.choice(alphabet) for _ in range(r.randint(0, longest))) for _ in range(n)]


def test_words_are_those_of_the_pattern():
    rows = [*texts(1, 300, ["a", "B", "é", "9", " ", "-", "ß", "\n", "中"]), "", "a", "ab"]
    raw, offsets = utf8_buffer(pa.array([*rows, None]))
    starts, ends, hashes, before = wordarrays.words(raw, offsets)
    data = raw.tobytes()
    for i, row in enumerate(rows):
        mine = [lower(data[a:b].decode()) for a, b in zip(starts[before[i] : before[i + 1]], ends[before[i] : before[i + 1]], strict=True)]
        assert mine == WORD.findall(lower(row))
    known = {}
    for a, b, h in zip(starts, ends, hashes, strict=True):
        assert known.setdefault(lower(data[a:b].decode()), h) == h
    assert len(set(known.values())) == len(known)


@pytest.fixture(scope="module")
def ranks():
    from dyadic import _tokenizer_assets

    return bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))


def test_bpe_equals_the_library(ranks):
    from dyadic import _tokenizer_assets
    import tiktoken

    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    vocabulary = bpe.Vocabulary(ranks)
    encoder, decoder = pretokens.Encoder(vocabulary.encode_words, memo=500), bpe.Decoder(ranks)
    rows = [*texts(2, 3000, ["'s", "'", "t", "re", "ll", " ", "  ", "\n", "é", "1", "²", "!", "中", "\x1c", "A", "　", "thing"]), "", "x" * 3000, "ab" * 400, "'" * 40, " " * 30]
    for first in range(0, len(rows), 100):
        some = rows[first : first + 100]
        ids, cut = encoder.ids(some)
        for i, row in enumerate(some):
            one = ids[cut[i] : cut[i + 1]]
            assert one.tolist() == library.encode_ordinary(row)
            assert decoder.decode(one)[0].tobytes().decode() == row
    with pytest.raises((ValueError, IndexError)):
        decoder.decode(np.array([50256 + 5]))


def test_equal_hashes_do_not_mix_pre_tokens(ranks, monkeypatch):
    """With a hash of two values nearly all pre-tokens collide, in a block and with the memo."""
    encoder, plain = pretokens.Encoder(bpe.Vocabulary(ranks).encode_words), pretokens.Encoder(bpe.Vocabulary(ranks).encode_words)
    rows = [texts(7, 20, ["a", "b", "thing", " ", "é"]), texts(8, 20, ["c", "d", " ", "\n"])]
    want = [[x.tolist() for x in plain.ids(some)] for some in rows]
    whole = pretokens.wordarrays.span_hashes
    monkeypatch.setattr(pretokens.wordarrays, "span_hashes", lambda *a: whole(*a) % np.uint64(2))
    assert [[x.tolist() for x in encoder.ids(some)] for some in rows] == want


def test_added_tokens_are_the_librarys():
    from dyadic import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    library, encoder = Tokenizer.from_file(path), token_store.LibraryEncoder(path, memo=40)
    end = "<|endoftext|>"
    rows = [f"{end}hi", f"hi {end}", f"hi {end} there", f"a{end}b", end * 3, end[:-1], f" {end}  {end}\n", "", *texts(4, 300, [end, "<|", "|>", "end", " ", "a", "é", "\n", "'s"])]
    ids, cut = encoder.ids(rows)
    assert [ids[a:b].tolist() for a, b in zip(cut[:-1], cut[1:], strict=True)] == [library.encode(t, add_special_tokens=False).ids for t in rows]


def test_perfect_hash_fills_every_slot(ranks):
    keys = bpe.byte_hashes(list(ranks)[:5000])
    assert sorted(bpe.PerfectHash(keys).slots(keys).tolist()) == list(range(5000))


def test_flac_round_trip_and_damage():
    r = np.random.default_rng(1)
    rows = [r.integers(-128, 128, 64), np.zeros(128), np.full(300, -128), (100 * np.sin(np.arange(9000) / 20)), np.cumsum(r.integers(-1, 2, 5000)) % 100 - 50, np.array([127, -128] * 200), np.array([5]), np.array([1, 2, 3])]
    samples = np.concatenate(rows).astype(np.int8)
    offsets = np.concatenate([[0], np.cumsum([len(x) for x in rows])])
    streams = flac.encode_streams(samples, offsets)
    back, at = flac.decode_streams(streams)
    assert (back == samples).all() and (at == offsets).all()
    assert len(streams[3]) < 9000  # predicted and Rice-coded
    info, seek, _ = flac.read_metadata(streams[3])
    assert info["samples"] == 9000 and [p[0] for p in seek] == [0, 4096, 8192]
    bad = bytearray(streams[3])
    bad[-10] ^= 1
    with pytest.raises(ValueError):
        flac.decode_streams([bytes(bad)])


def test_checksums_of_the_format():
    assert flac.crc8(b"123456789") == 0xF4
    data = np.frombuffer(b"123456789", np.uint8)
    assert flac.crc16_many(data, np.array([0]), np.array([9])).tolist() == [0xFEE8]


def brute_hits(docs, items, size=13):
    windows = {}
    for key, text in items:
        w = WORD.findall(lower(text or ""))
        n = min(size, len(w))
        for i in range(len(w) - n + 1 if w else 0):
            windows.setdefault(tuple(w[i : i + n]), set()).add(str(key))
    out = []
    for text in docs:
        w = WORD.findall(lower(text or ""))
        hit, found = [False] * len(w), set()
        for n in {len(x) for x in windows}:
            for p in range(len(w) - n + 1):
                if tuple(w[p : p + n]) in windows:
                    hit[p : p + n] = [True] * n
                    found |= windows[tuple(w[p : p + n])]
        out.append((len(w), sum(hit), found))
    return out


def test_fm_index_finds_what_brute_force_finds():
    r = random.Random(5)
    vocabulary = ["aa", "bb", "cc"]
    docs = [" ".join(r.choice([*vocabulary, "zz"]) for _ in range(r.randint(0, 60))) for _ in range(80)]
    docs += [docs[3]] * 5 + ["", " ".join(vocabulary * 200)]
    items = [(i, " ".join(r.choice(vocabulary) for _ in range(n))) for i, n in enumerate([1, 2, 3, 4, 13, 14, 20])] + [(99, " ".join(vocabulary * 6)), (7, None)]
    raw, offsets = utf8_buffer(pa.array(docs))
    phrases = fm_index.Phrases(items)
    n, spans, pairs = fm_index.shard_hits(raw, offsets, phrases)
    for i, (words, hit, found) in enumerate(brute_hits(docs, items)):
        assert n[i] == words and spans[spans[:, 0] == i][:, 3].sum() == hit
        assert {phrases.ids[k] for k in pairs[pairs[:, 0] == i][:, 1]} == found


def test_suffix_order_is_the_sorted_one():
    r = np.random.default_rng(3)
    seq = np.append(np.where(r.random(400) < 0.05, 0, r.integers(1, 3, 400)), 0)
    seps = np.cumsum(seq == 0)

    def key(i):
        out = []
        for j in range(i, len(seq)):
            out.append((0, int(seps[j])) if seq[j] == 0 else (1, int(seq[j])))
            if seq[j] == 0:
                return out
        return out

    assert fm_index.suffix_order(seq, 3).tolist() == sorted(range(len(seq)), key=key)


def test_removed_spans():
    assert fm_index.remove_spans("aé bb cc", [(0, 3), (7, 9)]) == " bb "


def test_kneser_ney_sums_to_one():
    models = language_id.Models({"a": ["abab abba"] * 3, "b": ["cdcd cc"] * 3}, order=3)
    h, n, found = models.entropies(["abab", "zz", "", "12"])
    assert h[0, 0] < h[0, 1] and found.tolist() == [4, 2, 0, 0]
    total = sum(np.exp(-(models.entropies([f"ab{c}"])[0][0, 0] * 3 - models.entropies(["ab"])[0][0, 0] * 2)) for c in "abcd")
    assert total <= 1.0 + 1e-6
    assert models.predict([None or "", "12"])[0] == ["und", "und"]


def test_order_min_hash_similarity():
    r = random.Random(2)
    a = np.array([r.randrange(1 << 32) for _ in range(300)], np.uint32)
    b = a.copy()
    b[100] ^= 1
    assert order_minhash.similarity(a, a) == 1.0
    assert order_minhash.similarity(a, b) == pytest.approx((296 - 5) / (296 + 5))
    moved = np.concatenate([a[150:], a[:150]])
    assert order_minhash.similarity(a, moved) == 0  # order decides
    assert order_minhash.similarity(a, moved, moved=True) > 0.9  # by its shingles
    assert order_minhash.similarity(a, a[:150]) < 0.8
    keys = order_minhash.Sketcher(3, 18).keys(order_minhash.labelled(order_minhash.shingles(a)))
    same = (keys == order_minhash.Sketcher(3, 18).keys(order_minhash.labelled(order_minhash.shingles(b)))).mean()
    assert same > 0.7


def test_packed_counts_and_hashes():
    r = np.random.default_rng(1)
    keys = np.unique(r.integers(0, 1 << 63, 5000, dtype=np.uint64) * np.uint64(2))
    for bits in (0, 3, 6, 15):
        part = 5 % (1 << bits)
        mine = np.unique(ngram_lm.kept_bits(keys[(keys >> np.uint64(64 - bits)) == part] if bits else keys, bits))
        assert (ngram_lm.unpack_hashes(ngram_lm.pack_hashes(mine, bits), part, bits) == mine).all()
    counts = r.integers(0, 1 << 40, 100)
    assert (ngram_lm.unpack_counts(ngram_lm.pack_counts(counts)) == counts).all()


def test_chunks_depend_on_content_alone():
    r = np.random.default_rng(7)
    ids = r.integers(0, 50000, 20000)
    ends = token_store.cut_points(ids, np.array([0, 20000]))[0]
    assert ends[-1] == 20000 and max(np.diff([0, *ends])) <= token_store.MOST
    moved = token_store.cut_points(np.concatenate([[7] * 10, ids]), np.array([0, 20010]))[0]
    assert len(set(e - 10 for e in moved) & set(ends)) > len(ends) // 2
    assert token_store.cut_points(np.zeros(0, np.int64), np.array([0, 0])) == [[]]


def test_joint_crc_is_the_crc_of_the_whole():
    import zlib

    a, b, c = b"abc" * 100, b"", b"xyz" * 33
    left = np.array([len(b) + len(c), len(c), 0])
    parts = token_store.shifted_crc(np.array([zlib.crc32(x) for x in (a, b, c)], np.uint32), left)
    assert int(np.bitwise_xor.reduce(parts)) == zlib.crc32(a + b + c)
