"""Quality rules (1), toxicity (3) and the quality classifier (8)."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphdigest.llm import bayes_quality, common, mcd_rules, mil_toxicity
from graphdigest.llm.text_stats import base_stats
from tests.conftest import SMALL

MIDDLE = "/root/testdata/sf0.01"

RNG = random.Random(9)
WORDS = [f"{a}{b}" for a in "bdfgklmn" for b in ("ara", "eno", "ilu", "oti")]


def prose(n):
    return " ".join(RNG.choice(WORDS) + RNG.choice(["", "", ".", ","]) for _ in range(n))


def slow_stats(text):
    words = [w for w in "".join(" " if c in " \t\n\r\x0b\x0c" else c for c in text or "").split(" ") if w]
    windows = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    hit = {j for i, w in enumerate(windows) if windows.count(w) > 1 for j in (i, i + 1, i + 2)}
    lines, seen, dup = (text or "").split("\n"), set(), 0
    for x in lines:
        if x.strip(" \t\r\x0b\x0c"):
            dup += x in seen
            seen.add(x)
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text or ""), dup, len(hit)


def test_base_stats():
    for text in [None, "", "a", "a b c a b c", "x\nx\n\n \n\nx\r\n", "a a a a", "| # < é ü\x85ö", "\u00a0 b\u2028c", *("\n".join(RNG.choice(["a b c", "d", "", "a b c d e"]) for _ in range(RNG.randint(0, 30))) for _ in range(40))]:
        assert base_stats(text)[:5] == slow_stats(text), text


def test_chi_square():
    assert mcd_rules.chi2_quantile(0.975, 5) == pytest.approx(12.8325, abs=1e-3)
    assert mcd_rules.chi2_cdf(3.8415, 1) == pytest.approx(0.95, abs=1e-4)


def corpus(spark):
    rows = [(i, prose(RNG.randint(60, 300)), "en", "s0" if i % 3 else f"s{i % 7}") for i in range(600)]
    rows += [(1000 + i, " ".join(w + "%%$" for w in prose(120).split()), "en", "s0") for i in range(40)]
    rows += [(2000, None, None, None), (2001, "", "fr", "s1"), (2002, "two words", "fr", None), (2003, "one two three " * 40, "en", "s0"), (0, rows[0][1], "en", "s0"), (None, prose(100), "en", "s1")]
    return spark.createDataFrame([(*r, "x", 1.0) for r in rows], "doc_id long, text string, lang string, source string, k string, d2 double")


def plain_mcd(x):
    """The same steps over one group in numpy, exact order statistics in place of bins: rows, centre and scatter."""
    m = np.median(x, axis=0)
    s = (np.quantile(x, 0.75, axis=0) - np.quantile(x, 0.25, axis=0)) / 1.349
    floor = np.diag(np.square(mcd_rules.FLOOR))
    w = np.linalg.inv(np.diag(s**2) + floor)
    dist = lambda: np.einsum("ij,jk,ik->i", x - m, w, x - m)
    for _ in range(mcd_rules.STEPS):
        near = np.argsort(dist())[: int(np.ceil(mcd_rules.SHARE * len(x)))]
        m = x[near].mean(axis=0)
        w = np.linalg.inv(mcd_rules.consistency(min(0.999, len(near) / len(x))) * np.cov(x[near].T, bias=True) + floor)
    near = dist() <= mcd_rules.chi2_quantile(0.975, 5)
    return near.sum(), x[near].mean(axis=0), mcd_rules.consistency(0.975) * np.cov(x[near].T, bias=True)


def shrunk(own, parent):
    n, prior = own[0], mcd_rules.PRIOR
    return (n, *((n * a + prior * b) / (n + prior) for a, b in zip(own[1:], parent[1:])))


def test_quality_rules(spark):
    docs = corpus(spark)
    got = mcd_rules.quality_rules(docs).collect()
    assert len(got) == docs.count()
    by = {r["doc_id"]: r for r in got}
    assert all(by[1000 + i]["base_failed"] is False and by[1000 + i]["kept"] is False for i in range(40))
    assert all(by[i]["kept"] for i in range(600))
    for i in (2000, 2001, 2002, 2003):
        assert by[i]["base_failed"] and not by[i]["kept"]
    assert by[None]["kept"]
    stats = mcd_rules.text_statistics(docs).where("NOT base_failed").select("k", "source", *[f"x{i}" for i in range(5)]).toPandas()
    whole = stats[[f"x{i}" for i in range(5)]].to_numpy()
    top = plain_mcd(whole)
    english = shrunk(top, top)  # one language only
    for source, rows in stats.groupby("source"):
        x = rows[[f"x{i}" for i in range(5)]].to_numpy()
        _, m, scatter = shrunk(plain_mcd(x), english)
        w = np.linalg.inv(scatter + np.diag(np.square(mcd_rules.FLOOR)))
        want = np.einsum("ij,jk,ik->i", x - m, w, x - m)
        mine = np.array([by[None if np.isnan(k) else k]["distance2"] for k in rows["k"]])
        assert np.corrcoef(want, mine)[0, 1] > 0.999 and ((want > 30.86) == (mine > 30.86)).all(), source
    assert mcd_rules.quality_rules(docs.limit(0)).count() == 0
    kept = mcd_rules.keep_documents(docs)
    assert kept.columns == docs.columns and kept.count() == sum(r["kept"] for r in got)


def test_toxicity_learns_sentences(spark):
    bad = ["vexor", "grubnak"]
    rows, labels = [], []
    for i in range(900):
        text = ". ".join(prose(RNG.randint(5, 15)).replace(".", "") for _ in range(RNG.randint(2, 12)))
        toxic = i % 5 == 0
        if toxic:
            parts = text.split(". ")
            parts[1] += f" {RNG.choice(bad)}."
            text = ". ".join(parts)
        rows.append((i, text, "en", "s", i))
        labels.append((i, int(toxic)))
    rows += [(5000, None, None, None, 0), (5001, "", "en", "s", 0), (5002, "grubnak " * 3000, "en", "s", 0), (3, rows[3][1], "en", "s", 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, score long")
    marked = spark.createDataFrame([*labels, *labels[:5], (None, 1), (7, None)], "doc_id long, toxic int")
    model = mil_toxicity.fit(docs, marked)
    got = {r["doc_id"]: r for r in mil_toxicity.score_documents(docs, model).collect()}
    out = [(i, y) for i, y in labels if got[i]["held_out"]]
    assert 100 < len(out) < 300 and np.mean([got[i]["predicted"] == y for i, y in out]) > 0.97
    assert got[5000]["score"] == got[5001]["score"] == 0.0 and got[5002]["predicted"] == 1
    spans = mil_toxicity.locate_sentences(docs, model).where("doc_id < 900").collect()
    assert spans and all(any(w in r["text"] for w in bad) for r in spans)
    text = {i: t for i, t, *_ in rows}
    assert all(text[r["doc_id"]][r["start"] : r["end"]] == r["text"] for r in spans)
    assert mil_toxicity.score_documents(docs.limit(0), mil_toxicity.fit(docs, marked.limit(0))).count() == 0


def test_noisy_or_gradient_is_right():
    docs = [(1, 4, [[0], [1, 2]]), (0, 6, [[2]]), (1, 2, [[0, 1]]), (0, 3, [])]
    bags = mil_toxicity.Bags.of(docs)
    at, b = np.array([0.7, 0.2, 1.1]), -2.0
    loss, grad = mil_toxicity.loss_and_gradient(bags, at, b)
    for i in range(4):
        step = np.eye(4)[i] * 1e-6
        up, down = (mil_toxicity.loss_and_gradient(bags, at + sign * step[:3], b + sign * step[3])[0] for sign in (1, -1))
        assert grad[i] == pytest.approx((up - down) / 2e-6, rel=1e-4, abs=1e-7)
    w, b = mil_toxicity.fit_noisy_or(bags, 3)
    score = lambda d: 1 - np.prod([1 - 1 / (1 + np.exp(-(b + sum(w[f] for f in s)))) for s in d[2]] + [1 - 1 / (1 + np.exp(-b))] * (d[1] - len(d[2])))
    assert all((score(d) > 0.5) == (d[0] == 1) for d in docs)


def test_scores_are_a_plain_noisy_or(spark):
    weights = {"bad": 3.0, "wors-": 1.5, "worst": 2.0}
    model = mil_toxicity.SentenceModel(weights, -3.0)
    texts = [None, "", "Fine words.", "A bad day. The worst, worst one! And so on", "bad bad bad", "x\n\n..", "bad. " * 300]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r for r in mil_toxicity.score_documents(docs, model).collect()}
    for i, text in enumerate(texts):
        clean = 1.0
        for sentence in (text or "").replace("!", ".").replace("\n", ".").split("."):
            words = set(sentence.split())
            if words:
                z = -3.0 + sum(weights.get(f, 0.0) for w in words for f in [w.strip(",").lower(), *(w.strip(",").lower()[:n] + "-" for n in (4, 5, 6, 7, 8) if len(w.strip(",")) > n)])
                clean *= 1 - 1 / (1 + np.exp(-z))
        assert got[i]["score"] == pytest.approx(1 - clean, abs=1e-12), text
        assert got[i]["predicted"] == int(1 - clean >= 0.5)


def test_posterior_is_brute_force(spark):
    rows = [(RNG.choice(["a", "b", "c", "d"]), RNG.choice(["x", "y"]), RNG.uniform(-6, 6), i) for i in range(300)] + [("e", "x", -5.0, 300), ("e", "x", -5.0, 301), ("", "", 0.0, 302)]
    scored = spark.createDataFrame(rows, "host string, path string, logit double, c_0 long")
    got = {r["c_0"]: r for r in bayes_quality.posterior(scored, *bayes_quality.site_priors(scored)).collect()}
    p = [1 / (1 + np.exp(-z)) for _, _, z, _ in rows]
    hosts = {h: [x for x, r in zip(p, rows) if r[0] == h] for h in {r[0] for r in rows}}
    paths = {k: [x for x, r in zip(p, rows) if r[:2] == k] for k in {r[:2] for r in rows}}
    n, rate = len(p), sum(p) / len(p)
    within = rate * (1 - rate)

    def kappa(between, freedom, spread):
        tau = (between - freedom * within) / spread
        return min(max(within / tau - 1 if tau > 0 else 1e6, 1.0), 1e6)

    host_kappa = kappa(sum(len(v) * (np.mean(v) - rate) ** 2 for v in hosts.values()), len(hosts) - 1, n - sum(len(v) ** 2 for v in hosts.values()) / n)
    path_kappa = kappa(sum(len(v) * (np.mean(v) - np.mean(hosts[h])) ** 2 for (h, _), v in paths.items()), len(paths) - len(hosts), n - sum(len(v) ** 2 / len(hosts[h]) for (h, _), v in paths.items()))
    for host, path, z, i in rows:
        of_host = (host_kappa * rate + sum(hosts[host])) / (host_kappa + len(hosts[host]))
        of_path = (path_kappa * of_host + sum(paths[host, path])) / (path_kappa + len(paths[host, path]))
        odds = z - np.log(rate / (1 - rate)) + np.log(of_path / (1 - of_path))
        assert got[i]["host_rate"] == pytest.approx(of_host) and got[i]["path_rate"] == pytest.approx(of_path)
        assert got[i]["score"] == pytest.approx(1 / (1 + np.exp(-odds))) and got[i]["kept"] == (odds >= 0)


def test_quality_holds_out(spark):
    docs, labels = (common.table(spark, MIDDLE, t) for t in ("documents", "labels"))
    learned = labels.where(~mil_toxicity.held_out(F.col("doc_id")))
    got = bayes_quality.classify(docs, learned).join(labels.where(mil_toxicity.held_out(F.col("doc_id"))), "doc_id").toPandas()
    assert len(got) > 50 and (got["kept"] == (got["quality"] == 1)).mean() > 0.97


def test_stages_take_columns_of_any_name(spark):
    from graphdigest.llm import bayes_join, template_decontam

    text = " ".join(prose(60) for _ in range(2))
    rows = [(1, text, "en", "s", 9, (1, 2)), (2, text, "en", "s", 9, (3, 4)), (3, None, None, None, None, None)]
    extra = ("gk", "lk", "ak", "k", "c_0", "m", "w", "h", "q", "class_id", "gid", "logit")
    docs = spark.createDataFrame([(*r, *[7] * len(extra)) for r in rows], "doc_id long, text string, lang string, source string, n_chars long, odd struct<`a b`:int,`c-d`:int>, " + ", ".join(f"{c} int" for c in extra))
    bench = spark.createDataFrame([(1, prose(30))], "item_id long, text string")
    labels = spark.createDataFrame([(1, 1)], "doc_id long, quality int")
    for out, kept in ((bayes_quality.keep_documents(docs, labels), {1, 2, 3}), (mcd_rules.keep_documents(docs), {1, 2}), (bayes_join.keep_one(docs), {1, 3}), (template_decontam.drop_leaks(docs, bench), {1, 2, 3})):
        assert out.schema.names == docs.schema.names and {r["doc_id"] for r in out.collect()} == kept


def test_quality_classifier(spark):
    docs = common.table(spark, SMALL, "documents").withColumn("host", F.lit(1)).withColumn("logit", F.lit(2))
    labels = common.table(spark, SMALL, "labels")
    more = docs.unionByName(spark.createDataFrame([(None, None, None, None, None, 1, 2), (9_999, "", "en", "s", 0, 1, 2)], docs.schema))
    got = bayes_quality.classify(more, labels)
    rows = got.collect()
    assert len(rows) == docs.count() + 2
    marked = got.join(labels, "doc_id").toPandas()
    assert ((marked["kept"]) == (marked["quality"] == 1)).mean() > 0.9
    assert all(min(r["host_rate"], 0) <= r["path_rate"] <= 1 for r in rows)
    kept = bayes_quality.keep_documents(more, labels)
    assert kept.columns == more.columns and kept.count() == sum(r["kept"] for r in rows)
    assert bayes_quality.classify(docs.limit(0), labels).count() == 0
    assert bayes_quality.classify(docs, labels.limit(0)).where("kept").count() == docs.count()


def test_sparse_sites_shrink(spark):
    rows = [("big", "a", 3.0)] * 400 + [("bad", "a", -3.0)] * 200 + [("bad", "b", -3.0), ("new", "a", -3.0)]
    priors, n, rate = bayes_quality.site_priors(spark.createDataFrame(rows, "host string, path string, logit double"))
    by = {(r["host"], r["path"]): r for r in priors.collect()}
    assert n == 4 and by["big", "a"]["path_rate"] > 0.9 and by["bad", "a"]["path_rate"] < 0.1
    assert by["bad", "b"]["path_rate"] < 0.15
    assert by["bad", "a"]["path_rate"] < by["new", "a"]["host_rate"] < rate
