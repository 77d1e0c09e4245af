"""Byte BPE, token records and packing: against the public libraries, over odd texts, by round trips."""

import base64
import random
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
from graphletlab import _tokenizer_assets as P
import pytest
import tiktoken
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from graphletlab.llm import library_tokens, packing, rank_bpe, token_records
from graphletlab.session import scratch_path, write_scratch

RANKS = P.path("byte_bpe_50k.tiktoken")
SCHEMA = "doc_id bigint, text string, ids string, extra int"
ODD = [None, "", " ", "\n\n", "a", "the the the", "don't  stop\n now", "naïve café 漢字 ２３ ́x", "x" * 3000, "ab" * 1500 + " " * 200, "<|endoftext|> End.<|startoftext|>!"]


def rows(spark, texts):
    return spark.createDataFrame([(i, t, "clash", i) for i, t in enumerate(texts)], SCHEMA)


def public_encoding():
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(RANKS, "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_queue_pops_least_rank_and_leftmost_position():
    queue = rank_bpe.RankQueue()
    for rank, at in [(700, 4), (3, 9), (3, 2), (50_000, 1), (700, 0)]:
        queue.push(rank, at)
    assert [queue.pop() for _ in range(3)] == [(3, [2, 9]), (700, [0, 4]), (50_000, [1])] and not queue.top


def test_encoding_equals_the_library():
    own, draw = rank_bpe.encoder(RANKS, P.PATTERN), random.Random(1)
    texts = [t or "" for t in ODD] + ["".join(draw.choice("abet his\n  éß漢  \t12!.'") for _ in range(draw.choice([3, 40, 400]))) for _ in range(200)]
    reference = public_encoding()
    for t in texts:
        assert np.frombuffer(own(t), "<i4").tolist() == reference.encode_ordinary(t)


def test_encode_and_decode_round_trip(spark):
    encoded = rank_bpe.encode_documents(rows(spark, ODD), RANKS, P.PATTERN)
    assert encoded.columns.count("ids") == 1 and set(encoded.columns) == {"doc_id", "text", "ids", "extra"}
    got = {r["doc_id"]: bytes(r["decoded"]) for r in rank_bpe.decode_documents(encoded, RANKS).collect()}
    assert got == {i: (t or "").encode() for i, t in enumerate(ODD)}
    assert rank_bpe.encode_documents(rows(spark, []), RANKS, P.PATTERN).count() == 0


def test_ids_outside_the_vocabulary_raise(spark):
    bad = spark.createDataFrame([([1, 60_000],)], "ids array<int>")
    with pytest.raises(Exception, match="outside the vocabulary"):
        rank_bpe.decode_documents(bad, RANKS).collect()


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_pieces_give_the_ids_of_whole_texts(name):
    draw, library = random.Random(2), Tokenizer.from_file(P.path(name))
    encode = library_tokens.encoder(P.path(name))
    some = lambda signs, n: ["".join(draw.choice(signs) for _ in range(draw.choice([1, 5, 30, 300]))) for _ in range(n)]
    mixed = some("abTHe's  't,.;:!?*#$\n\t\u0301éß²9½漢Σİ-_|<> \u00a0\x1c\x85\u2003", 400)
    # words with single spaces and line feeds, as most texts are
    plain = [(sep if i % 7 == 0 else "") + draw.choice(" \n").join(w for w in some("abTHe't,.;!?#$éß²9½漢ΣİÀ×-_|<", 40) if w) + ("" if i % 5 else "<|endoftext|>") for i, sep in enumerate(" \n" * 40)]
    texts = [*ODD, *mixed, *plain, None, ""]
    want = [e.ids for e in library.encode_batch([t or "" for t in texts], add_special_tokens=False)]
    for kind in (pa.string(), pa.large_string()):
        for at, size in [(0, len(texts)), (5, 300), (450, 60), *((i, 1) for i in range(0, len(texts), 9)), (0, 0)]:
            ids, offsets = encode(pa.array(texts, kind).slice(at, size))
            assert [ids[a:b].tolist() for a, b in zip(offsets, offsets[1:])] == want[at : at + size]


def test_frames_detect_damage():
    framed = token_records.frame(b"payload")
    assert bytes(token_records.unframe(memoryview(framed))[0]) == b"payload"
    for at in (0, 9, 13, len(framed) - 1):
        broken = bytearray(framed)
        broken[at] ^= 1
        with pytest.raises(ValueError):
            token_records.unframe(memoryview(bytes(broken)))


def test_records_round_trip_in_order_and_shuffled(spark):
    folder = scratch_path(spark, "records-test")
    docs = rows(spark, ODD).unionByName(rows(spark, ["twice"] * 2).withColumn("doc_id", F.lit(50).cast("bigint"))).unionByName(rows(spark, ["no id"]).withColumn("doc_id", F.lit(None).cast("bigint")))
    token_records.write_records(docs, folder, P.path("word_bpe_49k.json"), 1, partitions=3)
    index = token_records.read_index(spark, folder).cache()
    library = Tokenizer.from_file(P.path("word_bpe_49k.json"))
    want = sorted((t or "", library.encode(t or "", add_special_tokens=False).ids + [1]) for t in [*ODD, "twice", "twice", "no id"])
    ordered = sorted(token_records.read_records(token_records.in_file_order(index), folder).collect(), key=lambda r: r["start"])
    mixed = token_records.read_records(token_records.shuffled(index, 3), folder).collect()
    assert sorted(r["ids"] for r in ordered) == sorted(r["ids"] for r in mixed) == sorted(ids for _, ids in want)
    assert ordered[0]["doc_id"] is None
    assert [r["start"] for r in ordered] == np.concatenate([[0], np.cumsum([r["n_tokens"] for r in ordered])[:-1]]).tolist()
    r = token_records.checksum_rows(spark.createDataFrame([([7, 70_000],)], "ids array<bigint>")).first()
    assert r["ids_crc32"] == zlib.crc32(np.array([7, 70_000], "<u4").tobytes())


def test_empty_table_gives_an_empty_index(spark):
    folder = scratch_path(spark, "records-empty")
    token_records.write_records(rows(spark, []), folder, P.path("word_bpe_49k.json"), 1)
    assert token_records.read_records(token_records.read_index(spark, folder), folder).count() == 0


def test_cut():
    assert packing.cut(5, 4) == [(0, 1), (1, 4)] and packing.cut(8, 4) == [(0, 4), (4, 4)] and packing.cut(4, 4) == [(0, 4)]


def test_plan_uses_every_piece_and_beats_best_fit():
    draw = random.Random(4)
    for n in (1, 7, 60, 2000):
        counts: dict[int, int] = {}
        for _ in range(n):
            s = min(100, int(draw.lognormvariate(3, 0.8)) + 1)
            counts[s] = counts.get(s, 0) + 1
        kinds, left = packing.plan(dict(counts), 100), dict(counts)
        for filling, times in kinds:
            assert sum(filling) <= 100
            for s in filling:
                left[s] -= times
        assert not any(left.values())
        used = sum(t for _, t in kinds)
        assert packing.lower_bound({s: c for s, c in counts.items()}, 100) <= used <= sum(t for _, t in packing.best_fit(counts, 100))


def least_sequences(lengths, capacity):
    """By trying every place for every length."""
    best = len(lengths)

    def place(i, rooms):
        nonlocal best
        if len(rooms) >= best:
            return
        if i == len(lengths):
            best = len(rooms)
            return
        for r in set(rooms):
            if r >= lengths[i]:
                k = rooms.index(r)
                place(i + 1, rooms[:k] + (r - lengths[i],) + rooms[k + 1 :])
        place(i + 1, (*rooms, capacity - lengths[i]))

    lengths = sorted(lengths, reverse=True)
    place(0, ())
    return best


def test_plan_finds_the_optimum_that_best_fit_misses():
    draw, missed, tried = random.Random(11), 0, 0
    while missed < 60:
        tried += 1
        capacity = draw.choice([20, 30, 50])
        lengths = [draw.randint(2, capacity * 2 // 3) for _ in range(draw.randint(6, 11))]
        counts = dict(Counter(lengths))
        if tried % 25 and sum(t for _, t in packing.best_fit(counts, capacity)) == packing.lower_bound(counts, capacity):
            continue
        want = least_sequences(lengths, capacity)
        missed += sum(t for _, t in packing.best_fit(counts, capacity)) > want
        kinds = packing.plan(counts, capacity, nodes=10**6, completions=10**6)
        assert sum(t for _, t in kinds) == want
        assert sum(t for _, t in packing.plan(counts, capacity)) == want  # the usual limits are enough here
        assert Counter(s for f, t in kinds for s in f * t) == counts and all(sum(f) <= capacity for f, _ in kinds)
    many = {6: 100, 5: 100, 4: 100, 3: 200, 2: 200}  # the same by the hundred: volume 2500
    assert sum(t for _, t in packing.plan(many, 10)) == 250


def test_pieces_equal_whole_texts(spark):
    texts = [*ODD, " ".join(f"word{i}." for i in range(4000)), "x " * 2047, "same", "same"]
    library = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    docs = rows(spark, texts).unionByName(rows(spark, ["no id", "no id"]).withColumn("doc_id", F.lit(None).cast("bigint"))).unionByName(rows(spark, ["other text"]))
    got = packing.pack_pieces(write_scratch(packing.tokenize_pieces(docs, P.path("byte_bpe_50k.json"), 0, 2048), "pieces-whole"), 2048).collect()
    want = []
    for i, t in [*enumerate(texts), (None, "no id"), (None, "no id"), (0, "other text")]:
        ids = [*library.encode(t or "", add_special_tokens=False).ids, 0]
        first = len(ids) if len(ids) <= 2048 else len(ids) % 2048 or 2048
        cuts = [0, *range(first, len(ids) + 1, 2048)]
        want += [(str(i), k, a, b - a, zlib.crc32(np.array(ids[a:b], "<u4").tobytes())) for k, (a, b) in enumerate(zip(cuts, cuts[1:]))]
    assert sorted((str(r["doc_id"]), r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in got) == sorted(want)
    places = sorted((r["sequence_id"], r["offset"], r["length"]) for r in got)
    assert all(b[1] == (a[1] + a[2] if a[0] == b[0] else 0) for a, b in zip(places, places[1:]))


def test_packed_sequences_have_no_gap(spark):
    docs = rows(spark, [*ODD, *["word " * n for n in (1, 3, 50, 700, 3000)]])
    pieces = write_scratch(packing.tokenize_pieces(docs, P.path("byte_bpe_50k.json"), 0, 2048, with_ids=True), "pieces-test")
    got = packing.pack_pieces(pieces, 2048).orderBy("sequence_id", "offset").collect()
    assert len(got) == pieces.count()
    at: dict[int, int] = {}
    for r in got:
        assert r["offset"] == at.get(r["sequence_id"], 0) and len(r["ids"]) == r["length"]
        at[r["sequence_id"]] = r["offset"] + r["length"]
    assert max(at.values()) <= 2048
    assert packing.pack_pieces(write_scratch(packing.tokenize_pieces(rows(spark, []), P.path("byte_bpe_50k.json"), 0, 2048), "pieces-empty"), 2048).count() == 0


@pytest.mark.parametrize("name,most", [("byte_bpe_50k.json", 1 << 19), ("byte_bpe_50k.json", 4), ("word_bpe_49k.json", 1 << 19), ("word_bpe_49k.json", 4)])
def test_pieces_of_earlier_calls_are_not_encoded_again(monkeypatch, name, most):
    """Also with a memory that a few pieces fill; ids stay those of whole texts."""
    library, sent = Tokenizer.from_file(P.path(name)), []

    class Spy:
        from_file = staticmethod(lambda path: Spy())
        get_vocab = staticmethod(library.get_vocab)
        to_str = staticmethod(library.to_str)

        @staticmethod
        def encode_batch_fast(texts, add_special_tokens):
            sent.append("".join(texts))
            return library.encode_batch_fast(texts, add_special_tokens=add_special_tokens)

    monkeypatch.setattr("tokenizers.Tokenizer", Spy)
    monkeypatch.setattr(library_tokens, "REMEMBERED", most)
    encode = library_tokens.encoder.__wrapped__(P.path(name))
    for texts in (["one quixotic word, two\nthree", None, ""], ["three quixotic words!", "two two one"], ["a quixotic, one", "zebra |"]):
        ids, at = encode(pa.array(texts, pa.string()))
        assert [ids[a:b].tolist() for a, b in zip(at, at[1:])] == [library.encode(x or "", add_special_tokens=False).ids for x in texts]
    if most > 4:
        assert sum("quixotic" in x for x in sent) == 1
