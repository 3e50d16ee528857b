"""Nulls in any column, repeated rows and ids, very long texts, empty tables and clashing columns, for operators and pipeline."""

import hashlib
import math
import random
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline as P
from clonegraph.llm import bpe, jaccard_join, minhash, queries, secrets, suffix_dedup, token_files, toxicity, url_filter
from clonegraph.llm.runtime import materialize

from test_operators import LONG, ROWS, prose, shingle_set

CLASH = "sid int, toxicity string, fingerprint string, token_ids string, decoded string, secret_spans string, n int, text2 string, c long"


@pytest.fixture(scope="module")
def odd(spark):
    """Null ids, repeated rows, an id with two texts, a long text, and columns named like those the operators make."""
    rows = [*ROWS, (None, prose(1, 60)), (None, None), ROWS[0], (7, "another text of seven"), (900, " ".join(LONG for _ in range(40)))]
    full = [(i, t, "s", "en", None, 1, "x", "x", "x", "x", "x", 1, "x", 2) for i, t in rows]
    return rows, spark.createDataFrame(full, f"doc_id long, text string, source string, lang string, n_chars long, {CLASH}").repartition(3)


def test_counts_of_rows_and_columns(spark, odd):
    rows, df = odd
    labels = spark.createDataFrame([(1, 1), (2, 0), (None, 1), (3, None)], "doc_id long, toxic int")
    e = queries.encoder()
    model = toxicity.fit(df, labels)
    for made, name in ((toxicity.scored(df, model), "toxicity"), (minhash.fingerprint(df), "fingerprint"), (bpe.encoded(df, e), "token_ids"), (secrets.scan(df), "secret_spans")):
        assert made.count() == len(rows) and sorted(made.columns) == sorted(df.columns) and made.columns[-1] == name
    for digest in (secrets.digest(df), suffix_dedup.digest(df), minhash.digest(df), jaccard_join.linked(df), bpe.digest(df, e), token_files.digest(df, queries.tokenizer_path(queries.TOKEN_FILE)), toxicity.digest(df, labels)):
        assert digest.count() == len(rows) and digest.where("doc_id is null").count() == 2
    empty = df.limit(0)
    assert toxicity.digest(empty, labels).count() == toxicity.digest(empty, labels.limit(0)).count() == minhash.near_pairs(empty).count() == toxicity.passages(empty, model).count() == 0
    assert jaccard_join.keep_one(df).columns == df.columns


def test_rows_that_share_an_id(spark, odd):
    rows, df = odd
    got = {}
    for r in jaccard_join.linked(df).collect():
        got.setdefault(r["doc_id"], set()).add((r["n_shingles"], r["component_id"]))
    assert got[None] == {(len(shingle_set(rows[-5][1])), None), (0, None)}
    assert {c for _, c in got[7]} == {7} and len(got[7]) == 2 and got[1] == {(56, 1)}
    kept = jaccard_join.keep_one(df)
    assert kept.where("doc_id = 1").count() == 1 and kept.where("doc_id is null").count() == 2


def test_toxicity_scores_rows_alone(spark):
    r = random.Random(2)
    rows = []
    for i in range(300):
        w = prose(i, 60).split()
        if i % 5 == 0:
            w[10:10] = ["awfulword", "nastyword"]
        rows.append((i, " ".join(w)))
    labels = spark.createDataFrame([(i, int(i % 5 == 0)) for i in range(300)], "doc_id long, toxic int")
    df = spark.createDataFrame(rows, "doc_id long, text string")
    model = toxicity.fit(df, labels)
    long = rows[5][1] + " " + " ".join(prose(1000 + k, 500) for k in range(60))
    extra = [*rows, rows[0], (None, rows[0][1]), (777, long), (778, None)]
    got = toxicity.scored(spark.createDataFrame([(*x, 0.5, "clash") for x in extra], "doc_id long, text string, toxicity double, a string"), model).collect()
    by = {}
    for x in got:
        by.setdefault(x["text"], set()).add(x["toxicity"])
    assert len(got) == len(extra) and all(len(v) == 1 for v in by.values())
    # by brute force: the log-odds of each word, all segments, the curve
    for i in (0, 1, 5, 6):
        s, e, h, woff = toxicity.tokens(np.frombuffer(rows[i][1].encode(), np.uint8), np.array([0, len(rows[i][1])]))
        x = model.word_scores(h)
        best = max((sum(x[a:b]) for a in range(len(x)) for b in range(a + 1, len(x) + 1)), default=0)
        found = toxicity.maximal_segments(x)
        assert max((v for _, _, v in found), default=0) == pytest.approx(max(0, best))
    assert r is not None and {x["toxicity"] for x in got if x["text"] is None} == {float(model.score(pa.array([""]))[0])}


def test_urls_of_repeated_ids_and_clashing_columns(spark):
    rows = [(1, "https://x.net/en/5", "a", 0.1), (1, "https://x.net/en/5", "b", 0.2), (None, "https://a.org/x", "c", None), (2, "h" * 70000 + "://y", "d", 1.0), (3, None, None, None)]
    got = url_filter.judge(spark.createDataFrame(rows, "page_id long, url string, host string, score double")).collect()
    assert len(got) == 5 and sorted(r["rule"] or "" for r in got) == ["", "", "", "", "org/"]
    assert {r["host"] for r in got} == {"x.net", "a.org", "y", ""}


def test_url_models_count_every_url_with_a_rule(spark):
    """Counts and threshold over more URLs than any bounded sample held, against a fit of the same URLs in one place."""
    from pyspark.sql import functions as F

    n = 48000
    url = F.when(F.col("id") % 2 == 0, F.concat(F.lit("https://good"), F.col("id") % 7, F.lit(".org/x/"), F.col("id"))).otherwise(F.concat(F.lit("https://bad.com/de/"), F.col("id")))
    pages = spark.range(n).select(F.col("id").alias("page_id"), url.alias("url"))
    f = url_filter.fit(pages)
    rows = pages.withColumn("held", F.pmod(F.xxhash64("url"), F.lit(4)) == 3).collect()
    part = lambda odd, held: url_filter.byte_view(pa.array([r["url"] for r in rows if r["page_id"] % 2 == odd and r["held"] == held]))
    for got, odd in ((f.good, 0), (f.bad, 1)):
        buf, offs = part(odd, False)
        want = url_filter.Markov().fit(buf, offs)
        assert got.total[0].sum() == len(buf)
        for k in range(url_filter.ORDER + 1):
            assert (got.pair[k] == want.pair[k]).all() and (got.total[k] == want.total[k]).all() and (got.kinds[k] == want.kinds[k]).all()
    assert f.threshold == pytest.approx(sum(f.score(*part(odd, True)).mean() for odd in (0, 1)) / 2)


def test_url_models_by_brute_force():
    """The smoothed variable-order model against a plain reading of its counts."""
    good, bad = [f"https://good.net/en/{i}" for i in range(60)], [f"https://bad.net/zz/{i}" for i in range(60)]
    f = url_filter.Filter(good, bad)
    one = f.score(*url_filter.byte_view(pa.array(good[:5] + bad[:5])))
    assert (one[:5] > f.threshold).all() and (one[5:] < f.threshold).all()
    together, apart = f.score(*url_filter.byte_view(pa.array(["https://q.org/1", "https://good.net/en/3"]))), [f.score(*url_filter.byte_view(pa.array([u])))[0] for u in ("https://q.org/1", "https://good.net/en/3")]
    assert together.tolist() == pytest.approx(apart)
    for m in (f.good, f.bad):  # probabilities over all next bytes sum to one, but for counts of other contexts that share a cell of the hashed tables
        for prefix in (b"", b"h", b"https://good.n", b"zzzzqqq"):
            rows = [prefix + bytes([c]) for c in range(256)]
            total = m.log_likelihood(*url_filter.byte_view(pa.array(rows, pa.binary()))) * (len(prefix) + 1)
            base = 0.0 if not prefix else float(m.log_likelihood(*url_filter.byte_view(pa.array([prefix], pa.binary())))[0]) * len(prefix)
            assert sum(math.exp(t - base) for t in total) == pytest.approx(1, abs=0.02)


def test_fingerprints_by_brute_force(spark):
    """Signatures by their definition with plain integers; likeness near the true Jaccard."""
    rows = [(i, prose(5, 200) if i == 0 else " ".join(prose(5, 200).split()[: 200 - 12 * i] + prose(50 + i, 12 * i).split())) for i in range(8)] + [(8, None), (9, "one two")]
    sig = minhash.signatures(pa.array([t or "" for _, t in rows]))
    a, b = minhash._coefficients(minhash.PERMUTATIONS)
    from clonegraph.llm import kernels
    from clonegraph.llm.runtime import chunks

    for (i, t), s in zip(rows, sig):
        if not t:
            assert (s == 0xFFFF).all()
            continue
        for _, _, buf, offs in chunks(pa.array([t])):
            _, _, h, woff = kernels.words(buf, offs)
            x, _ = kernels.shingles(h, woff)
        assert len(set(x.tolist())) == len(shingle_set(t))
        for j in (0, 1, 64, 127):
            least = min((int(v) * int(a[j]) + int(b[j])) % (1 << 64) for v in x)
            assert int(kernels.mix(np.array([least], np.uint64))[0]) >> 48 == s[j]
    for i in range(1, 8):
        x, y = shingle_set(rows[0][1]), shingle_set(rows[i][1])
        true = len(x & y) / len(x | y)
        assert abs(minhash.likeness(sig[:1], sig[i : i + 1])[0] - true) < 4 * math.sqrt(0.25 / 128)
    got = {r["doc_id"]: r for r in minhash.digest(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    texts = {i: t or "" for i, t in rows}
    for i in range(10):
        follow = texts[i - 1] if i else texts[9]
        new = minhash.edited(texts[i], follow)
        s = minhash.signatures(pa.array([texts[i], new, follow]))
        assert got[i]["edited_sha256"] == hashlib.sha256(new.encode()).hexdigest()
        assert got[i]["near_edited"] == pytest.approx((s[0] == s[1]).mean()) and got[i]["near_next"] == pytest.approx((s[0] == s[2]).mean())
        assert got[i]["fingerprint"] == minhash.hexed(s[:1])[0] and got[i]["edited_fingerprint"] == minhash.hexed(s[1:2])[0]


def test_pipeline_with_nulls_repeats_and_clashing_columns(spark, sf, odd):
    rows, df = odd
    docs, counts = df, []
    for _, stage in P.STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf))
        assert docs.columns == df.columns
        counts.append(Counter(r["doc_id"] for r in docs.select("doc_id").collect()))
    assert counts[0][None] == counts[1][None] == counts[2][None] == 2 and counts[1][1] == counts[2][1] == 1
    last = P.STAGES[-1][1](spark, docs, sf)
    assert last.columns == ["doc_id", "source", "n_tokens", "token_ids"] and last.count() == docs.count()
    assert docs.where(F.length("text") == 0).count() == 0
