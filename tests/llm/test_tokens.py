import base64
import hashlib

from condensa import _tokenizer_assets
import pytest
import tiktoken
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from condensa.llm import bpe, token_counts
from condensa.llm.bpe import ByteBPE, read_ranks
from condensa.llm.perfect_hash import PerfectHash
from condensa.llm.token_counts import TokenCounter

RANKS = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
OURS = ByteBPE(read_ranks(RANKS), _tokenizer_assets.PATTERN)
THEIRS = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks={base64.b64decode(a): int(b) for a, b in map(bytes.split, open(RANKS, "rb"))}, special_tokens={})
COUNTER = TokenCounter(_tokenizer_assets.path("byte_bpe_50k.json"))
LIBRARY = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))

EDGES = ["", " ", "  ", "a", " a", "a ", "a  b", "a \n b", "\n\na b\n", "don't we'll  it's", "x y z", "naïve — 東京 12³ ½", "\x1c a \x1c b", "<|endoftext|>", "a <|endoftext|> b<|endoftext|>", "ab" * 3000, "é" * 500, "a\tb c\r\n"]


@pytest.mark.parametrize("text", EDGES)
def test_edges(text):
    assert OURS.encode(text) == THEIRS.encode_ordinary(text)
    assert OURS.decode(OURS.encode(text)) == text.encode()
    assert COUNTER.count(text) == len(LIBRARY.encode(text, add_special_tokens=False).ids)


@settings(max_examples=300, deadline=None)
@given(st.text(alphabet=st.one_of(st.sampled_from(" \n\t'ab1.é  "), st.characters(blacklist_categories=("Cs",))), max_size=60))
def test_random(text):
    assert OURS.encode(text) == THEIRS.encode_ordinary(text)
    assert COUNTER.count(text) == len(LIBRARY.encode(text, add_special_tokens=False).ids)


def test_perfect_hash_is_minimal():
    keys = [str(k).encode() for k in range(5000)]
    index = PerfectHash(keys)
    assert sorted(map(index.slot, keys)) == list(range(5000))


def test_full_caches_change_nothing():
    small = ByteBPE(read_ranks(RANKS), _tokenizer_assets.PATTERN)
    small.pieces.most = small.spaced.most = 2
    text = "the quick brown fox, the quick brown fox jumps over it all again and again"
    assert small.encode(text) == THEIRS.encode_ordinary(text)


def test_words_between_spaces():
    """Letters, letters with a mark and letters with more behind them share what was merged once, whatever turn the cache takes."""
    text = "x qarithmogen qarithmogen. qarithmogen\nqarithmogen, qarithmogen's qarithmogen.. qarithmogén qarithmogen1 it's qarithmogen) .a 'tis ß. ª"
    for most in (2, 4, 1000):
        coder, seen = ByteBPE(read_ranks(RANKS), _tokenizer_assets.PATTERN), []
        coder.spaced.most = coder.pieces.most = most
        merged, coder.merged = coder.merged, lambda raw: seen.append(raw) or merged(raw)
        assert coder.encode(text) == THEIRS.encode_ordinary(text) and coder.encode(f"{text} {text}") == THEIRS.encode_ordinary(f"{text} {text}")
    assert seen.count(b" qarithmogen") == 1, most


def test_cache_keeps_what_is_asked_for():
    made = []
    cache = bpe.Chunks(lambda x: made.append(x) or x, 10)
    assert all(cache[x] == x and cache["often"] == "often" for x in map(str, range(200)))
    assert made.count("often") == 1 and len(cache) + len(cache.older) <= 10


def test_queries_on_odd_rows(spark, tmp_path):
    """op2 and op5 as registered, on null, empty, long and repeated texts, beside the libraries."""
    rows = [(1, "the quick brown fox"), (1, "the quick brown fox"), (None, "a  b"), (2, None), (3, ""), (4, "naïve ½ <|endoftext|> " * 400), (5, "ab" * 4000), (5, "other")]
    spark.createDataFrame([(d, t, 7, "x") for d, t in rows], "doc_id bigint, text string, ids int, n_tokens string").write.parquet(f"{tmp_path}/documents.parquet")
    sha = lambda x: hashlib.sha256(x).hexdigest()
    own = lambda t: THEIRS.encode_ordinary(t or "")
    want = sorted((str(d), len(own(t)), sha(" ".join(map(str, own(t))).encode()), sha((t or "").encode())) for d, t in rows)
    got = bpe.op2_byte_bpe(spark, str(tmp_path)).select("doc_id", "n_tokens", "ids_sha256", "decoded_sha256").collect()
    assert sorted((str(x[0]), *x[1:]) for x in got) == want
    size = lambda t: len(LIBRARY.encode(t or "", add_special_tokens=False).ids)
    got = token_counts.op5_token_counts(spark, str(tmp_path)).select("doc_id", "n_bytes", "n_tokens", "over_limit").collect()
    assert sorted((str(x[0]), *x[1:]) for x in got) == sorted((str(d), len((t or "").encode()), size(t), size(t) > 512) for d, t in rows)


def test_queries_on_empty_tables(spark, tmp_path):
    spark.createDataFrame([], "doc_id bigint, text string").write.parquet(f"{tmp_path}/documents.parquet")
    assert bpe.op2_byte_bpe(spark, str(tmp_path)).count() == 0 and token_counts.op5_token_counts(spark, str(tmp_path)).count() == 0
