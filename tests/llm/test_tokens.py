import hashlib
import random

import numpy as np
from obscura import _tokenizer_assets
import pytest
import sentencepiece
from tokenizers import Tokenizer

from obscura.llm import pieces, simple8b, tokenbin

ODD = ["", " ", "a", " a", "a ", "  a  b", "a\nb", "a\n b", "\n", "\n\na", "x▁y", "▁", "naïve \U0001f600 zz", "\x00a\x01", "aaaa aaaaa aaaaaaa", "\t\ta  b", "don't 's 12 345!!", "</s> <s> <unk> <0x0A>", "<|endoftext|>", "a" * 3000, "ab" * 2000, "日本語 テキスト"]


def texts(n: int) -> list[str]:
    r = random.Random(5)
    pool = "abcdethn  \n.,é世▁'0123ß"
    return ODD + ["".join(r.choice(pool) for _ in range(r.randrange(60))) for _ in range(n)]


def test_piece_ids_and_decoding_equal_the_library():
    path = _tokenizer_assets.path("piece_bpe_32k.model")
    lib = sentencepiece.SentencePieceProcessor(model_file=path)
    ours = pieces.Pieces(path)
    every = texts(400)
    for t, (ids, decoded) in zip(every, ours.encode(every), strict=True):
        want = [*lib.encode(t), lib.eos_id()]
        assert ids.decode() == " ".join(map(str, want)), repr(t)
        assert decoded.decode() == lib.decode(want), repr(t)


def test_byte_level_ids_equal_the_library():
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    lib = Tokenizer.from_file(path)
    e = "<|endoftext|>"
    assert lib.encode(e, add_special_tokens=False).ids == [50256]
    marked = [e, e + e, f"{e}head", f"{e} head", f"a middle {e} of it", f"a middle{e}of\n it", f"tail {e}", f"tail{e}", f"\n{e}\n", "<|endof text|>", e.upper(), e[:-1], " ".join([e, "word"] * 500)]
    every = texts(600) + marked
    for t, got in zip(every, tokenbin.PieceEncoder(path).encode(every), strict=True):
        assert np.frombuffer(got, "<u4").tolist() == lib.encode(t, add_special_tokens=False).ids, repr(t)


def test_known_pieces_are_whole_in_any_order_of_texts():
    """Texts are not looked through for white space, so nothing that holds some may be known; ids do not depend on earlier texts."""
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    lib, ours = Tokenizer.from_file(path), tokenbin.PieceEncoder(path)
    every = [*texts(300), "a\tb c", "a\t b", "a b\t", "x a\tb y", "\na b", "a b\n", "a\n\nb", "a\u3000b c\u2028", "b a\x1cc d\x85 e", " ", "\n"]
    for order in (every, every[::-1]):
        for at in range(0, len(order), 50):
            part = order[at : at + 50]
            for t, got in zip(part, ours.encode(part), strict=True):
                assert np.frombuffer(got, "<u4").tolist() == lib.encode(t, add_special_tokens=False).ids, repr(t)
    assert ours.known and all(tokenbin.whole(p.removeprefix("\n")) for p in ours.known)


@pytest.mark.parametrize("bits", [1, 3, 9, 16, 33, 60, 64])
@pytest.mark.parametrize("n", [0, 1, 59, 256, 257, 5000])
def test_simple8b_round_trip(bits, n):
    r = np.random.default_rng(n + bits)
    v = r.integers(0, 2**bits, n, dtype=np.uint64, endpoint=False) if bits < 64 else r.integers(0, 2**64, n, dtype=np.uint64)
    v[r.random(n) < 0.3] &= np.uint64(7)
    words, offsets = simple8b.encode(v)
    assert (simple8b.decode(words, offsets, n) == v).all()


def test_shards_hold_documents_in_order(spark, tmp_path):
    rows = [(5, "five five"), (None, "none"), (2, None), (5, "again"), (9, "x" * 5000)]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as start", "2 as path")
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    got = sorted(tokenbin.encode_and_read(df, path).collect(), key=lambda x: x["start"])
    assert [x["doc_id"] for x in got] == [None, 2, 5, 5, 9]
    assert got[1]["n_tokens"] == 1
    assert [x["start"] for x in got] == np.cumsum([0] + [x["n_tokens"] for x in got])[:-1].tolist()
    empty = tokenbin.encode_and_read(df.limit(0), path)
    assert empty.count() == 0


def test_digests_of_odd_rows(spark):
    df = spark.createDataFrame([(1, None), (None, "a b"), (1, "")], "doc_id long, text string").selectExpr("*", "7 as ids")
    got = pieces.digests(df, _tokenizer_assets.path("piece_bpe_32k.model")).collect()
    assert [x["n_tokens"] for x in got] == [1, 3, 1]
    assert got[0]["decoded_sha256"] == hashlib.sha256(b"").hexdigest()
