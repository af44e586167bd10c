import random

from edgestream import _tokenizer_assets as P
import pytest
import tiktoken

from edgestream.llm import bpe, token_files
from edgestream.session import scratch

PATH = P.path("byte_bpe_multi_50k.tiktoken")
RANKS = bpe.read_ranks(PATH)
TRUE = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=RANKS, special_tokens={})


LETTERS = "abcdeéß 'st\n\t  １٣!?., 　漢字😀\x1c\x85"


def made_texts(n):
    rng = random.Random(5)
    return ["", " ", "\n \n x", "don't  stop\n\n", "a" * 3000, "x \n", *("".join(rng.choice(LETTERS) for _ in range(rng.randint(0, 40))) for _ in range(n))]


def test_as_the_library():
    enc = bpe.Encoder(RANKS, P.PATTERN)
    texts = made_texts(3000)
    assert [enc.encode(t).tolist() for t in texts] == [TRUE.encode_ordinary(t) for t in texts]
    assert enc.encode(None).tolist() == []


def test_every_piece_passes_determined_states():
    fst = bpe.Transducer(RANKS)
    pieces = sorted({p for t in made_texts(3000) for p in TRUE.decode_with_offsets(TRUE.encode_ordinary(t))[0].split()})
    data = [p.encode() for p in pieces if p.encode() not in RANKS]
    assert len(data) > 1000
    for d in data:
        assert fst.encode(d) == TRUE._core_bpe.encode_single_piece(d)
    made, states = fst.made, len(fst.open)
    assert made >= states - 1 > 1000
    # Read again, every byte finds its step.
    assert [fst.encode(d) for d in data[:500]] and fst.made == made


@pytest.mark.parametrize("most", [1, 50, 2000])
def test_states_are_bounded_and_hot_ones_stay(most):
    fst, full = bpe.Transducer(RANKS, most), bpe.Transducer(RANKS)
    rng = random.Random(2)
    for _ in range(400):
        d = "".join(rng.choice("abcdefgéß漢s t") for _ in range(rng.randint(1, 60))).encode()
        assert fst.encode(d) == full.encode(d)
        assert len(fst.steps) <= most and len(fst.open) <= 4 * most + 4
    assert fst.rounds > 0
    hot = b"zzyzxqqj"
    fst.encode(hot)
    if most >= 50:
        fst._evict()
        before = fst.made
        fst.encode(hot)
        assert fst.made == before


def test_tokens_leave_before_a_long_piece_ends():
    fst = bpe.Transducer(RANKS)
    rng = random.Random(3)
    for letters in ("a", "ab", "abcdefghij", "=-"):
        d = "".join(rng.choice(letters) for _ in range(20_000)).encode()
        assert fst.encode(d, 64) == TRUE._core_bpe.encode_single_piece(d)


def test_stream_decodes_whole_characters():
    text = "añ漢😀" * 50
    ids = TRUE.encode_ordinary(text)
    dec = bpe.Decoder(RANKS)
    parts = list(dec.decode_stream(ids, every=1))
    assert "".join(parts) == text and "\ufffd" not in "".join(parts)
    s = bpe.Utf8Stream()
    assert "".join(s.feed(bytes([b])) for b in text.encode()) + s.close() == text
    for bad in (50_256, -1, 1 << 40):
        with pytest.raises(ValueError):
            dec.decode([bad])


def test_broken_bytes_read_as_the_codec_does():
    rng = random.Random(4)
    pool = [0x41, 0xC3, 0xA9, 0xE6, 0xBC, 0xA2, 0xF0, 0x9F, 0x98, 0x80, 0xFF, 0xC0, 0xED, 0xA0, 0xE0, 0xF4, 0x90]
    dec = bpe.Decoder(RANKS)
    for _ in range(3000):
        data = bytes(rng.choice(pool) for _ in range(rng.randint(0, 9)))
        s = bpe.Utf8Stream()
        assert "".join(s.feed(bytes([b])) for b in data) + s.close() == data.decode("utf-8", "replace")
        ids = [RANKS[bytes([b])] for b in data]
        assert dec.decode(ids) == data
        assert "".join(dec.decode_stream(ids, every=2)) == data.decode("utf-8", "replace")


def test_digests_of_a_whole_table(spark):
    import hashlib

    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    got = {r.doc_id: r for r in bpe.digests(docs, PATH, P.PATTERN).collect()}
    rows = docs.select("doc_id", "text").collect()
    assert len(got) == len(rows)
    for r in rows:
        ids = TRUE.encode_ordinary(r.text or "")
        own = got[r.doc_id]
        assert own.n_tokens == len(ids)
        assert own.ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert own.decoded_sha256 == hashlib.sha256((r.text or "").encode()).hexdigest()


def test_frames(spark):
    rows = [(1, "the cat"), (2, None), (3, ""), (3, "the cat"), (None, "a  b\n")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = bpe.digests(df, PATH, P.PATTERN).collect()
    assert sorted(r.n_tokens for r in got) == sorted(len(TRUE.encode_ordinary(t or "")) for _, t in rows)
    back = bpe.decode_documents(bpe.encode_documents(df, PATH, P.PATTERN), PATH).collect()
    assert all(bytes(r.decoded) == (r.text or "").encode() for r in back)
    assert all(r.round_trip for r in bpe.encode_checked(df, PATH, P.PATTERN).collect())
    assert bpe.digests(df.limit(0), PATH, P.PATTERN).count() == 0


def test_token_files(spark):
    rows = [(i, list(range(i % 7))) for i in range(200)] + [(200, None), (201, [])]
    df = spark.createDataFrame(rows, "doc_id long, ids array<int>").repartition(3)
    folder = scratch(spark, "tokens")
    from edgestream.session import save

    placed = save(token_files.write_token_files(df, folder, 60_000), "placed")
    for block in (2, 10, 1 << 20):
        got = token_files.count_tokens(spark, folder, 60_000, 2, block, fan=4)
        joined = placed.join(got.selectExpr("element_at(split(path, '/'), -1) AS file", "ordinal", "n_tokens", "closed"), ["file", "ordinal"]).collect()
        assert {r.doc_id: r.n_tokens for r in joined} == {i: len(x or []) for i, x in rows} and all(r.closed for r in joined)


def test_open_end(spark):
    import numpy as np

    folder = scratch(spark, "tokens")
    path = folder.removeprefix("file://")
    import os

    os.makedirs(path)
    np.array([1, 2, 9, 9, 3], "<u2").tofile(f"{path}/a.bin")
    got = token_files.count_tokens(spark, folder, 9, 2, 4).orderBy("ordinal").collect()
    assert [(r.start, r.n_tokens, r.closed) for r in got] == [(0, 2, True), (3, 0, True), (4, 1, False)]
