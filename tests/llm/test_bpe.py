import hashlib
import random

from quotapath import _tokenizer_assets
import pytest
import tiktoken

from quotapath.llm import bpe

PATH = _tokenizer_assets.path("byte_bpe_50k.tiktoken")


@pytest.fixture(scope="module")
def library():
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe.read_ranks(PATH), special_tokens={})


def texts():
    rng = random.Random(3)
    odd = ["", " ", "\n\n", "  a", "a  ", "don't I'll 'twas 's", "<|endoftext|> x", "aaaaaaaaaaaaaaa", "x" * 300, "  em space  ", "数字123 漢字かな", "🙂🙃 é", "tab\t\tand\r\n end ", "\x1c \x1d a\x85b", "1234567890 12 3", "!!! ??? ...,,,"]
    pool = "abcdeé ß\n\t'sS 0123,.!—漢🙂"
    return odd + ["".join(rng.choice(pool) for _ in range(rng.randrange(1, 120))) for _ in range(400)]


def test_replay_equals_the_library(library):
    enc = bpe.Encoder(bpe.read_ranks(PATH), _tokenizer_assets.PATTERN)
    ts = texts()
    for t, runs in zip(ts, enc.block(ts), strict=True):
        assert enc.ids(runs) == library.encode_ordinary(t), t
        assert enc.decode(enc.ids(runs)) == t.encode()


def test_lower_rank_comes_up():
    """A merge can make a pair of lower rank than its own: that pair goes first."""
    ranks = {bytes([b]): b for b in range(256)} | {b"aba": 256, b"ab": 257, b"abab": 258}
    own = tiktoken.Encoding("t", pat_str=r"\S+|\s+", mergeable_ranks=ranks, special_tokens={})
    replay = bpe.MergeReplay(ranks)
    for n in range(1, 9):
        for k in range(1 << n):
            t = "".join("ab"[k >> i & 1] for i in range(n))
            assert list(replay.encode([t.encode()])[0]) == own.encode_ordinary(t), t


def test_query(docs, edges, no_docs, library):
    for df in (docs, edges):
        want = {r.doc_id: r.text or "" for r in df.collect()}
        got = bpe.round_trip(df, PATH, _tokenizer_assets.PATTERN).collect()
        assert len(got) == df.count()
        for r in got:
            ids = library.encode_ordinary(want[r.doc_id])
            assert (r.n_tokens, r.ids_sha256) == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest())
            assert r.decoded_sha256 == hashlib.sha256(want[r.doc_id].encode()).hexdigest()
    assert bpe.round_trip(no_docs, PATH, _tokenizer_assets.PATTERN).collect() == []


def test_encode_then_decode(edges):
    enc = bpe.encode(edges, PATH, _tokenizer_assets.PATTERN)
    got = sorted((r.doc_id, bytes(r.bytes)) for r in bpe.decode(enc, PATH).collect())
    assert got == sorted((r.doc_id, (r.text or "").encode()) for r in edges.collect())


def test_one_piece_alone(library):
    replay = bpe.MergeReplay(bpe.read_ranks(PATH))
    rng = random.Random(5)
    for n in (0, 1, 2, 7, 40, 500):
        piece = "".join(rng.choice("abehnrst") for _ in range(n)).encode()
        assert list(replay.encode_alone(piece)) == library.encode_ordinary(piece.decode())
    assert len(replay.encode_alone(b"x" * 200_000)) < 200_000  # in no quadratic time
