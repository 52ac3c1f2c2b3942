"""The corpus pipeline against a plain Python version of its stages."""

import hashlib
import zlib
from collections import Counter

from netquantiles import _tokenizer_assets
from tokenizers import Tokenizer

import corpus_pipeline
from netquantiles.llm.quality import judge
from tests.conftest import SMALL
from tests.llm.test_text_ops import brute_components, brute_lines, brute_targets


def test_stages_by_brute_force(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    rows = {r["doc_id"]: r for r in docs.collect()}
    texts = {i: r["text"] for i, r in rows.items() if judge(r["text"] or "")[-1]}
    texts = {i: text for i, _, _, text in brute_lines(list(texts.items()))}
    leads = brute_components(list(texts.items()), 5)
    texts = {i: t for i, t in texts.items() if leads[i] == i}
    sizes = Counter()
    for i, t in texts.items():
        sizes[rows[i]["source"]] += len(t.encode().split())
    target = brute_targets(dict(sizes))
    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = []
    for i, t in texts.items():
        rate = target[rows[i]["source"]] / sizes[rows[i]["source"]]
        u = int(hashlib.md5(f"42:{i}".encode()).hexdigest()[:8], 16) / 2**32
        ids = library.encode(t, add_special_tokens=False).ids
        row = (i, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(t.encode()).hexdigest())
        want += [row] * (int(rate) + (u < rate - int(rate)))
    got = [(r["doc_id"], r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in corpus_pipeline.run(spark, SMALL).collect()]
    assert sorted(got) == sorted(want)


def test_stages_keep_document_columns_and_odd_rows(spark):
    rows = [(None, None, None, None, None), (1, "", "en", "s", 0), (1, "", "en", "s", 0), (2, "word " * 30 + str(zlib.crc32(b"x")), "en", None, 5)]
    docs = spark.createDataFrame([(*r, "extra") for r in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint, quality string")
    for frame in (docs, docs.limit(0)):
        for _, stage in corpus_pipeline.STAGES[:-1]:
            out = stage(spark, frame, SMALL)
            assert out.columns == ["doc_id", "text", "lang", "source", "n_chars"]
            out.count()
        corpus_pipeline.STAGES[-1][1](spark, frame, SMALL).count()
