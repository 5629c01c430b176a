from setsim import _tokenizer_assets
from tokenizers import Tokenizer

from setsim.llm import packing


def test_the_special_string_is_encoded_as_by_the_plain_tokenizer():
    plain = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    fast, slow = packing.Tokens(), packing.Tokens(engine="json")
    assert [t.content for t in plain.get_added_tokens_decoder().values()] == [fast.special]
    for text in ("a <|endoftext|> b", "<|endoftext|>", "x<|endoftext|><|endoftext|>\ny", "no such string"):
        want = plain.encode(text, add_special_tokens=False).ids
        assert fast(text) == slow(text) == want
    assert fast("a <|endoftext|> b") == [64, 220, 50256, 275]
