from dupforge import _tokenizer_assets
import pytest

from dupforge.llm import bpe


@pytest.fixture(scope="module")
def vocabulary():
    return bpe.Vocabulary(bpe.load_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")))


def test_encoding_keeps_no_decimals(vocabulary):
    codec = bpe.Codec(vocabulary, _tokenizer_assets.PATTERN)
    texts = ["Some words, and more.", "", None, " odd  spaces\n here ", "a\n b", "x" * 90 + " é! 12,5 end.", "plain\nlines of text"]
    alone = [codec.encode(t) for t in texts]
    assert codec.parts and not codec.named and all(isinstance(i, int) for ids in codec.parts.values() for i in ids)
    assert alone == [codec.encode_named(t)[0] for t in texts]
    assert [codec.encode_named(t)[1] for t in texts] == [",".join(map(str, ids)) for ids in alone]
