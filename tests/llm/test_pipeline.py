"""The pipeline's stages, each against a brute-force version on its own input."""

import base64
import hashlib
import re

from trajengine import _tokenizer_assets as P
import tiktoken

import corpus_pipeline
from test_operators import jaccard_components
from trajengine.llm import mixing, toxicity


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "near_duplicates", "personal_values", "mixing", "tokens"]
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    stage = dict(corpus_pipeline.STAGES)
    ids = lambda df: sorted(r.doc_id for r in df.select("doc_id").collect())

    model = toxicity.learn(docs, labels)
    one = stage["toxicity"](spark, docs, sf).cache()
    assert one.columns == docs.columns
    assert ids(one) == sorted(r.doc_id for r in docs.collect() if model.score(toxicity.terms(r.text)) < 0.5)

    two = stage["near_duplicates"](spark, one, sf).cache()
    groups = jaccard_components([(r.doc_id, r.text) for r in one.collect()], 5, 80)
    assert two.columns == docs.columns and ids(two) == sorted(i for i, (_, _, kept) in groups.items() if kept)

    three = stage["personal_values"](spark, two, sf).cache()
    before, after = ({r.doc_id: r for r in x.collect()} for x in (two, three))
    assert three.columns == docs.columns and set(before) == set(after)
    personal = re.compile(r"[\w.+-]+@[\w.-]+\.\w+|\+1 \(\d{3}\) \d{3}-\d{4}|(?<![\w.])\d{1,3}(?:\.\d{1,3}){3}(?![\w.])")
    hidden = 0
    for i, r in before.items():
        assert len(after[i].text) >= len(r.text) - 30
        for value in set(personal.findall(r.text)):
            hidden += 1
            assert value not in after[i].text
        if not re.search(r"\d|@", r.text):
            assert after[i].text == r.text
    assert hidden

    four = stage["mixing"](spark, three, sf).cache()
    rates = mixing.document_rates(three, labels, targets=corpus_pipeline.WEIGHTS, budget=corpus_pipeline.BUDGET, most=corpus_pipeline.MOST, keep=corpus_pipeline.KEEP).collect()
    copies, good = {r.doc_id: r.rate for r in rates}, {r.doc_id for r in rates if r.p_good >= corpus_pipeline.KEEP}
    got = ids(four)
    assert good and good <= set(got)
    assert four.columns == docs.columns and all(int(copies[i]) <= got.count(i) <= int(copies[i]) + 1 for i in copies)

    five = stage["tokens"](spark, four, sf).collect()
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path("byte_bpe_50k.tiktoken"), "rb"))}
    library = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    texts = {r.doc_id: r.text for r in four.collect()}
    assert len(five) == len(got)
    for r in five:
        assert r.ids == library.encode_ordinary(texts[r.doc_id]) and r.decoded_sha256 == hashlib.sha256(texts[r.doc_id].encode()).hexdigest()
