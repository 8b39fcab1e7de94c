"""Strings of special tokens within texts: the ids of the library as it comes."""

import zlib

import numpy as np
from shelljoin import _tokenizer_assets as tok

from shelljoin.llm import packing, queries

TEXTS = [
    "one <|endoftext|> two",
    "<|endoftext|>",
    "It's<|endoftext|>'s",
    "a  <|startoftext|><|endoftext|>\n é b",
    "<|end<|endoftext|>oftext|>",
    "a <|ENDOFTEXT|> b <|endof text|>",
    "plain words, " * 40 + "<|endoftext|>" + " and more" * 300,
    "no special string",
    "",
]


def test_special_strings(spark):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(tok.path("word_bpe_49k.json"))
    docs = spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string")
    want = {}
    for i, t in enumerate(TEXTS):
        ids = [*library.encode(t, add_special_tokens=False).ids, 1]
        for n, a in enumerate(range(0, len(ids), 256)):
            want[i, n] = a, len(ids[a : a + 256]), zlib.crc32(np.array(ids[a : a + 256], "<u4").tobytes())
    rows = packing.pack(docs, queries.vocabulary("word_bpe_49k.json"), capacity=256).collect()
    assert {(r.doc_id, r.piece): (r.start, r.length, r.ids_crc32) for r in rows} == want
