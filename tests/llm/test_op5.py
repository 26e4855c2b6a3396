"""The table of frequent pre-tokens is that of all texts."""

from collections import Counter

from motif_blocks import _tokenizer_assets

from motif_blocks.llm import bpe_text, op5_token_counts

VOCAB = _tokenizer_assets.path("byte_bpe_50k.json")


def test_table_of_all_texts(spark):
    texts = [f"word{chr(97 + i % 26)}{chr(97 + i // 26 % 8)} {'q' * (i % 5)}" for i in range(40_000)]
    docs = spark.createDataFrame([(t,) for t in [*texts, None]], "text string")
    want = Counter(p for t in texts for p in bpe_text.pre_tokens(t))
    assert set(op5_token_counts.unpack(op5_token_counts.frequent_table(docs, VOCAB))) == set(want)
    top = sorted(want, key=lambda p: (-want[p], p))[:3]  # sums are given early with a small table
    assert list(op5_token_counts.unpack(op5_token_counts.frequent_table(docs, VOCAB, 3))) == top
