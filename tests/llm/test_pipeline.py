"""The pipeline against the stages done plainly, and the whole-table queries."""

from dupforge import _tokenizer_assets
import tiktoken

import corpus_pipeline
from dupforge.llm import bpe, neardup, pii, quality, queries
from tests.llm.test_operators import _brute_terms
from tests.llm.test_pure import _brute_hits


def test_pipeline_equals_plain_stages(spark, small_dir):
    docs = {r.doc_id: r for r in spark.read.parquet(f"{small_dir}/documents.parquet").collect()}
    good = {r.doc_id for r in quality.score_documents(spark.read.parquet(f"{small_dir}/documents.parquet"), spark.read.parquet(f"{small_dir}/labels.parquet")).collect() if r.predicted}
    sets = {i: neardup.shingle_set(docs[i].text, 5) for i in sorted(good)}
    top = {i: i for i in sets}

    def find(x):
        while top[x] != x:
            x = top[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                top[max(find(a), find(b))] = min(find(a), find(b))
    left = [i for i in sets if find(i) == i]
    items = [(str(r.item_id), r.text) for r in spark.read.parquet(f"{small_dir}/benchmark.parquet").collect()]
    left = [i for i, (n, hit, _) in zip(left, _brute_hits([docs[i].text for i in left], items), strict=True) if not (hit and 20 * hit >= n)]
    ref = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe.load_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")), special_tokens={})
    terms = _brute_terms([docs[i].text for i in left])

    def spans(text):
        own = set(pii.entities_of(text, pii.base_spans(text))) if text else set()
        return pii.all_spans(text, {w for e, w in terms if e in own})

    want = {i: ref.encode_ordinary(pii.sanitised(docs[i].text, spans(docs[i].text))) if docs[i].text else [] for i in left}
    got = {r.doc_id: list(r.tokens) for r in corpus_pipeline.run(spark, small_dir).collect()}
    assert got == want


def test_stages_keep_columns(spark, small_dir):
    docs = spark.read.parquet(f"{small_dir}/documents.parquet").limit(40)
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, small_dir).columns == docs.columns


def test_every_operator_has_a_query():
    assert {int(n[2:].split("_")[0]) for n in queries.queries()} == set(range(1, 11))
