"""The pipeline's stages, each against what its operator says of its own input."""

from pyspark.sql import functions as F

import corpus_pipeline as P
from clonegraph.llm import jaccard_join, mixing, queries, secrets, toxicity
from clonegraph.llm.runtime import materialize


def test_stages(spark, sf):
    docs = queries.table(spark, sf, "documents")
    columns, out = docs.columns, [docs]
    for _, stage in P.STAGES:
        out.append(materialize(stage(spark, out[-1], sf)))
    assert all(d.columns == columns for d in out[:-1])
    toxic = toxicity.scored(out[0], toxicity.fit(out[0], queries.table(spark, sf, "labels"))).where(F.col("toxicity") >= toxicity.CUT)
    assert out[1].count() == out[0].count() - toxic.count()
    heads = jaccard_join.linked(out[1]).where("doc_id = component_id").select("doc_id").distinct().count()
    assert out[2].count() == heads == out[2].select("doc_id").distinct().count()
    before, after = ({r["doc_id"]: r["text"] for r in d.collect()} for d in (out[2], out[3]))
    assert before.keys() == after.keys() and all(after[i] == secrets.redacted(t) for i, t in before.items())
    taken = {r["doc_id"]: r["taken"] for r in mixing.take(out[3]).where("taken > 0").collect()}
    words = {r["doc_id"]: r["w"] for r in out[4].groupBy("doc_id").agg(F.sum(F.regexp_count("text", F.lit(mixing.WORD))).alias("w")).collect()}
    assert words == taken
    e = queries.encoder()
    rows = out[4].join(out[5].select("doc_id", "token_ids"), "doc_id").where("n_chars < 2000").limit(40).collect()
    assert out[5].count() == out[4].count()
    assert all(any(e.decode(",".join(map(str, r["token_ids"]))) == t.encode() for t in [x["text"] for x in rows if x["doc_id"] == r["doc_id"]]) for r in rows)


def test_empty(spark, sf):
    docs = queries.table(spark, sf, "documents").limit(0)
    for _, stage in P.STAGES:
        docs = materialize(stage(spark, docs, sf))
    assert docs.count() == 0
