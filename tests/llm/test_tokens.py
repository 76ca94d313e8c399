from fewpass import _tokenizer_assets
import pytest
import sentencepiece
from hypothesis import given, settings
from hypothesis import strategies as st

from fewpass.llm import tokens

PATH = _tokenizer_assets.path("piece_bpe_32k.model")
CODER = tokens.load(PATH)
COUNTER = tokens.Counter(CODER, tokens.frequent(PATH))
WHOLE = sentencepiece.SentencePieceProcessor(model_file=PATH)
ODD = ["", " ", "  ", "\n", "\n\n a", "a  b\n  c ", "▁x ▁▁", "<s> </s> <unk> <0x0A>", "x" * 5000, "Ünï\tcode \U0001f600‍", "a\0b", "\r\n\x0b", "été 中文字 לא", " a" * 3000]


@pytest.mark.parametrize("text", ODD)
def test_odd_texts(text):
    assert COUNTER.counts([text]) == [len(WHOLE.encode(text))]


@settings(max_examples=300, deadline=None)
@given(st.lists(st.sampled_from([" ", "  ", "\n", "the", "ing", "▁", ",", "<s>", "é", "Ж", "9", "\t", "tion", "."]) | st.text(max_size=3), max_size=30).map("".join))
def test_sum_of_units_is_the_whole(text):
    assert COUNTER.counts([text]) == [len(WHOLE.encode(text))]


def test_rank_and_json_files():
    import tiktoken  # noqa: F401
    from tokenizers import Tokenizer

    text = "Hello, world's  <|endoftext|> 123 été"
    ranks = tokens.load(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    assert tokens.Counter(ranks, tokens.frequent(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))).counts([text]) == [len(ranks.model.encode_ordinary(text))]
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    assert tokens.Counter(tokens.load(path), tokens.frequent(path)).counts([text, ""]) == [len(Tokenizer.from_file(path).encode(text, add_special_tokens=False).ids), 0]


def test_cache_stays_bounded(monkeypatch):
    monkeypatch.setattr(tokens, "CACHE_UNITS", 10)
    c = tokens.Counter(CODER, tokens.frequent(PATH))
    for i in range(50):
        assert c.counts([f"zq{i}x{i} wv{i}"]) == [len(WHOLE.encode(f"zq{i}x{i} wv{i}"))]
    assert len(c.known) <= c.fixed + 14


def test_query(spark):
    rows = [(i, t, 0) for i, t in enumerate(ODD)] + [(99, None, 0), (0, "a", 0)]
    got = tokens.token_counts(spark.createDataFrame(rows, "doc_id long, text string, n_tokens int"), PATH, limit=3).collect()
    want = sorted((i, len((t or "").encode()), len(WHOLE.encode(t or "")), len(WHOLE.encode(t or "")) > 3) for i, t, _ in rows)
    assert sorted(map(tuple, got)) == want
