from skewgraph import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from skewgraph.llm.tokens import encode_texts

TEXTS = ["a <|endoftext|> b", "<|endoftext|>", "x<|endoftext|><|startoftext|>\ny", "two  blanks <|startoftext|> c", "<|ENDOFTEXT|> <|endof text|>", "a<|endoftext|>\n b", "plain words"]


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_added_tokens_in_texts_get_the_ids_of_the_default_encoder(name):
    path = _tokenizer_assets.path(name)
    library = Tokenizer.from_file(path)
    want = [library.encode(t, add_special_tokens=False).ids for t in TEXTS]
    assert [list(memoryview(x).cast("H")) for x in encode_texts(path, TEXTS)] == want
    assert any(max(ids) == library.token_to_id("<|endoftext|>") for ids in want)
