import zlib

import numpy as np
import pytest

import corpus_pipeline
from relmend.llm import packing


def test_ids_are_those_of_the_unmodified_tokenizer(spark, docs):
    public = pytest.importorskip("relmend._tokenizer_assets")
    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(public.path("byte_bpe_50k.json"))
    texts = ["a <|endoftext|> b", "<|endoftext|>", "x<|endoftext|><|endoftext|>  y\n", "no marker", "<|endoftext| >", None]
    frame = docs(list(enumerate(texts)))
    want = {i: [*whole.encode(t or "", add_special_tokens=False).ids, 1] for i, t in enumerate(texts)}
    assert want[0] == [64, 220, 50256, 275, 1]
    ids = {}
    for p in sorted(corpus_pipeline.pack(spark, frame, "").collect(), key=lambda p: (p.doc_id, p.start)):
        ids.setdefault(p.doc_id, []).extend(p.ids)
    assert ids == want
    for p in packing.pack_digest(frame).collect():
        assert p.doc_tokens == len(want[p.doc_id])
        assert p.ids_crc32 == zlib.crc32(np.array(want[p.doc_id][p.start : p.start + p.length], "<u4").tobytes())
