"""Added tokens of the tokenizer within texts."""

from icebergcube.llm import packing

DOCS = "doc_id long, text string"


def docs_of(spark, texts):
    return spark.createDataFrame(list(enumerate(texts)), DOCS)


def test_packing_added_tokens(spark):
    from tokenizers import Tokenizer

    from icebergcube import _tokenizer_assets

    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    enc = packing.encoder(packing.vocabulary(), packing.added_tokens())
    for t in ("a <|endoftext|> b", "<|endoftext|>", "x<|endoftext|><|endoftext|>\n\n y", "<|endoftext", "", "é  <|endoftext|>  ü 😀"):
        ids = tok.encode(t, add_special_tokens=False).ids
        assert enc.encode(t, allowed_special="all") == ids
        (r,) = packing.pack(docs_of(spark, [t])).collect()
        assert r.doc_tokens == len(ids) + 1 == r.length
