"""The pipeline against a brute-force version of its stages."""

import hashlib

from linkforge import _tokenizer_assets

import corpus_pipeline
from linkforge.llm import decontaminate, line_dedup, pieces, quality
from tests.llm.test_operators import components


def test_pipeline(spark, sf):
    got = {r.doc_id: (r.n_tokens, r.ids_sha256, r.decoded_sha256, len(r.ids)) for r in corpus_pipeline.run(spark, sf).collect()}
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in quality.judge(docs).filter("kept").collect()]
    key = lambda x: x.strip(line_dedup.SPACES).translate(str.maketrans(line_dedup.CAPITALS, line_dedup.SMALL))
    holders = {}
    for i, t in rows:
        for x in t.split("\n"):
            holders.setdefault(key(x), set()).add(i)
    rows = [(i, "\n".join(x for x in t.split("\n") if len(key(x)) < 40 or len(holders[key(x)]) < 5 or i == max(holders[key(x)]))) for i, t in rows]
    groups = components(rows, 5, 80)
    rows = [(i, t) for i, t in rows if groups[i][1] == i]
    items = [(str(r.item_id), r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    leaks = decontaminate.brute_force(rows, items)
    encode = pieces.rank_encoder(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN).encode_ordinary
    want = {}
    for i, t in rows:
        if not leaks[i][4]:
            ids = encode(t)
            want[i] = (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(t.encode()).hexdigest(), len(ids))
    assert got == want and len(got) > 50


def test_stages_keep_the_columns(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs.limit(0), sf).columns == docs.columns
