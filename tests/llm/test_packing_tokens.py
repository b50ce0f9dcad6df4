"""What op6 and the pipeline pack, against the tokenizer's file as it is."""

import zlib

import numpy as np
from closeset import _tokenizer_assets

import corpus_pipeline
from closeset.llm import packing, queries

TEXTS = ["a <|endoftext|> b", "<|endoftext|>", "<|endoftext|><|endoftext|> x", "<|ENDOFTEXT|> no", "plain text", "", "中文 <|endoftext|>\n\n"]


def want():
    from tokenizers import Tokenizer

    encoder = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    assert encoder.encode(TEXTS[0], add_special_tokens=False).ids == [64, 220, 50256, 275]
    ids = [np.array([*encoder.encode(t, add_special_tokens=False).ids, 0], "<u4") for t in TEXTS]
    return sorted((n, len(x), zlib.crc32(x.tobytes())) for n, x in enumerate(ids))


def test_added_tokens_are_ids(spark, tmp_path):
    docs = spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    for got in (queries.op6_best_fit_packing(spark, str(tmp_path)), corpus_pipeline.packing(spark, docs, str(tmp_path))):
        assert sorted((r["doc_id"], r["length"], r["ids_crc32"]) for r in got.collect()) == want()


def test_encoders_do_not_mix():
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    assert packing.load_encoder(path, True)(TEXTS[0]).tolist() == [64, 220, 50256, 275]
    assert len(packing.load_encoder(path)(TEXTS[0])) > 4
