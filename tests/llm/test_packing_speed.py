"""Packing's encoder: new words go through the tokenizer's fast form, with the ids of its ordinary one."""

from rulediv import _tokenizer_assets

from rulediv.llm import packing


class Fast:
    """A tokenizer without its slow form."""

    def __init__(self, model):
        self.model = model

    def encode_batch_fast(self, texts, **options):
        return self.model.encode_batch_fast(texts, **options)


def test_words_need_no_offsets():
    words = packing.WordIds(_tokenizer_assets.path("word_bpe_49k.json"))
    model, words.model = words.model, Fast(words.model)
    texts = ["Plain words, and plain WORDS again.", "café don't 12 x1y zz9. Ünï ,. \t", "", "只 one", "<|endoftext|> a"]
    got = words.encode([t.encode() for t in texts])
    assert [g.tolist() for g in got] == [model.encode(t, add_special_tokens=False).ids for t in texts]
