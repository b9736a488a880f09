"""Near duplicates (6), decontamination (2), quotations (4), licences (7) and the pipeline."""

import random
import uuid
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphdigest.llm import bayes_join, license_scan, quote_linking, template_decontam
from tests.conftest import SMALL

RNG = random.Random(12)
WORDS = [f"{a}{b}" for a in "bdfgklmnprst" for b in ("ara", "eno", "ilu", "oti", "uma")]


def prose(n):
    return [RNG.choice(WORDS) for _ in range(n)]


def shingles(text):
    w = (text or "").split()
    return {tuple(w)} if 0 < len(w) < 5 else {tuple(w[i : i + 5]) for i in range(len(w) - 4)}


def near_corpus():
    rows = []
    for g in range(25):
        base = prose(RNG.randint(60, 260))
        for _ in range(RNG.choice([1, 2, 3, 30])):
            text = list(base)
            for _ in range(RNG.choice([0, 0, 1, 2, 4, 7])):
                text[RNG.randrange(len(text))] = RNG.choice(WORDS)
            rows.append(" ".join(text))
    rows += ["", None, "   ", "a b", "a b", "a b c", "one two three four five", "one two three four five", " ".join(prose(9000))]
    return list(enumerate(rows)) + [(None, rows[0]), (0, rows[0])]


@pytest.fixture(scope="module")
def near(spark):
    rows = near_corpus()
    return rows, spark.createDataFrame([(i, t, "x", 7) for i, t in rows], "doc_id long, text string, class string, k int")


def test_links_are_brute_force(spark, near, monkeypatch):
    monkeypatch.setattr(bayes_join, "LEAST_BLOCK", 16)  # many blocks
    monkeypatch.setattr(bayes_join, "SLAB", 7)  # and many slabs of them
    rows, df = near
    ids = [(i, shingles(t)) for i, t in rows[:-1] if i is not None]
    links, root = {i: 0 for i, _ in ids}, {i: i for i, _ in ids}
    for x, (i, a) in enumerate(ids):
        for j, b in ids[x + 1 :]:
            if a and b and 5 * len(a & b) >= 4 * len(a | b):
                links[i] += 1
                links[j] += 1
                lo, hi = sorted((root[i], root[j]))
                root = {k: lo if r == hi else r for k, r in root.items()}
    got = bayes_join.link_documents(df).collect()
    assert len(got) == len(rows)
    for r in got:
        if r["doc_id"] is None:
            assert (r["class_id"], r["n_links"]) == (None, 0)
        else:
            assert r["class_id"] == root[r["doc_id"]]
            # the repeated row of document 0 counts as a copy for those linked to it
            extra = int(any(i == 0 for i, _ in ids) and r["class_id"] == root[0] and (r["doc_id"] == 0 or 5 * len(shingles(rows[0][1]) & shingles(rows[r["doc_id"]][1])) >= 4 * len(shingles(rows[0][1]) | shingles(rows[r["doc_id"]][1]))))
            assert r["n_links"] == links[r["doc_id"]] + extra
    kept = bayes_join.keep_one(df)
    assert kept.columns == df.columns
    assert sorted(r["doc_id"] for r in kept.where("doc_id IS NOT NULL").collect()) == sorted(i for i in root if root[i] == i)
    assert kept.where("doc_id IS NULL").count() == 1
    assert bayes_join.link_documents(df.limit(0)).count() == 0


def test_pruning_bound_and_intersections():
    least = bayes_join.least_matches(0.8, 1e-6)
    assert least[0] == 0 and least[160] < 128 and all(b >= a for a, b in zip(least, least[1:]))
    sets = [np.unique(np.array([RNG.randrange(400) for _ in range(RNG.randint(1, 300))], dtype=np.uint64)) for _ in range(40)]
    i, j = np.triu_indices(40, 1)
    want = [len(set(sets[a].tolist()) & set(sets[b].tolist())) for a, b in zip(i, j)]
    assert bayes_join.shared(sets, sets, i, j).tolist() == want
    assert bayes_join.shared(sets, sets, i[:3], j[:3]).tolist() == want[:3]
    a = bayes_join.minhash(np.arange(1000, dtype=np.uint64) * np.uint64(2654435761))
    b = bayes_join.minhash(np.arange(100, 1000, dtype=np.uint64) * np.uint64(2654435761))
    assert abs((a == b).mean() - 0.9) < 0.1
    assert bayes_join.THRESHOLD == Fraction(4, 5)


def test_reparameterised_items_are_found(spark):
    item = "In the small shop Anna Berg buys 12 kg of apples and then Anna Berg sells 5 kg of them to her brother Tom for 30 euros in total today"
    other = "in the small shop Maria Lund buys 48 kg of apples and then Maria Lund sells 7 kg of them to her brother Jan for 95 euros in total today"
    torn = "in the small shop Maria Lund buys 48 kg of apples and then Peter Holm sells 7 kg of them to her brother Jan for 95 euros in total today"
    plain = " ".join(prose(40))
    docs = [(1, f"{' '.join(prose(30))} {item}. {' '.join(prose(20))}"), (2, f"Well, {other}"), (3, f"Well, {torn}"), (4, " ".join(prose(200))), (5, None), (6, ""), (7, f"x {plain} y"), (7, f"x {plain} y"), (None, plain), (8, " ".join(plain.split()[:20]))]
    df = spark.createDataFrame([(i, t, 1) for i, t in docs], "doc_id long, text string, item_id int")
    bench = spark.createDataFrame([(1, item), (2, plain), (3, None), (4, ""), (5, "few words here")], "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]) for r in template_decontam.find_leaks(df.drop("item_id"), bench).collect()}
    assert {(1, 1), (2, 1), (7, 2), (None, 2)} <= got and not {d for d, _ in got} & {4, 5, 6}
    assert (3, 1) not in got
    kept = template_decontam.drop_leaks(df, bench)
    assert kept.columns == df.columns and {3, 4, 5, 6, None} <= {r["doc_id"] for r in kept.collect()}
    assert not {1, 2, 7} & {r["doc_id"] for r in kept.collect()}
    assert template_decontam.find_leaks(df.limit(0), bench).count() == 0 and template_decontam.find_leaks(df, bench.limit(0)).count() == 0


def test_copies_in_other_capitals_are_found(spark):
    item = "In the small shop Anna Berg buys 12 kg of apples and then Anna Berg sells 5 kg of them to her brother Tom for 30 euros in total today"
    plain = " ".join(prose(40))
    around = lambda i, t: f"{' '.join(prose(15))} {t} {' '.join(prose(15))}"
    docs = [(n * 10 + i, around(i, how(t))) for n, t in enumerate((item, plain), 1) for i, how in enumerate((str, str.upper, str.lower, str.title))] + [(30, " ".join(prose(200)).upper())]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    bench = spark.createDataFrame([(1, item), (2, plain)], "item_id long, text string")
    got = sorted((r["doc_id"], r["item_id"]) for r in template_decontam.find_leaks(df, bench).collect())
    assert got == [(n * 10 + i, n) for n in (1, 2) for i in range(4)]


def test_parts_and_edited_copies_are_found(spark):
    plain, short, brief = prose(40), prose(20), prose(15)
    changed = lambda w, at: w[:at] + ["qqq"] + w[at + 1 :]
    around = lambda w: " ".join(prose(15) + w + prose(15))
    docs = [(1, around(plain[:20])), (2, around(changed(short, 10))), (3, around(changed(brief, 7))), (4, around(brief[:7] + ["qqq"] + brief[7:])), (5, around(plain[:6])), (6, " ".join(prose(400))), (7, around(plain[15:30]).upper()), (8, " ".join(plain[:20]))]
    bench = spark.createDataFrame([(1, " ".join(plain)), (2, " ".join(short)), (3, " ".join(brief))], "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]): (r["n_matched"], r["n_windows"]) for r in template_decontam.find_leaks(spark.createDataFrame(docs, "doc_id long, text string"), bench).collect()}
    assert got == {(1, 1): (13, 33), (8, 1): (13, 33), (2, 2): (5, 13), (3, 3): (0, 8), (4, 3): (1, 8), (7, 1): (8, 33)}


def test_items_of_numbers_and_names_are_found(spark):
    """Recall over copies of items in which placeholders outnumber other words, and no leak of items not planted."""
    names = lambda n: [w.title() for w in prose(n)]
    dense = [lambda: " ".join(f"{RNG.randint(10, 9999)} {RNG.choice(('kg', 'cm', 'miles'))}" for _ in range(6)), lambda: " ".join(str(RNG.randint(10, 99999)) for _ in range(RNG.randint(5, 30)))]
    dense += [lambda: f"So {' '.join(names(7))} and {' '.join(names(4))} met", lambda: " ".join(f"{a} {RNG.randint(10, 999)}" for a in names(8))]
    items = [(i, dense[i % 4]()) for i in range(80)] + [(80, "7 8 9"), (81, "")]
    docs = [(i, f"{' '.join(prose(20))} {t if i % 3 else t.lower()}, {' '.join(prose(20))}") for i, t in items if i % 2 == 0] + [(100, " ".join(prose(300))), (101, " ".join(str(n) for n in range(500))), (None, items[1][1]), (102, None)]
    got = sorted(((r["doc_id"], r["item_id"]) for r in template_decontam.find_leaks(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()), key=str)
    assert got == sorted([(i, i) for i in range(0, 80, 2)] + [(None, 1)], key=str)


def test_template(spark):
    row = spark.createDataFrame([("He said Mr Smith ran 12.5 km, then 3kg (more) of \"it\".",)], "t string").select(template_decontam.template(F.col("t")).alias("x")).first()
    n, u, p = template_decontam.NUMBER, template_decontam.UNIT, template_decontam.NAME
    assert row["x"] == f"he said {p} {p} ran {n} {u} then {n}{u} more of it"


def test_quotes_are_linked(spark):
    rows = [
        (1, 0, "user", "How do I sort a list?\n\nAnd is it stable?"),
        (1, 1, "assistant", "> How do I sort a list?\nUse sorted.\n> And is it stable?\nYes."),
        (1, 5, "user", "On Monday X wrote:\n>> How do I sort a list?\n> Use sorted.\nThanks"),
        (1, 7, "user", "> and IS it   stable!\nstill the question"),
        (1, 9, "user", None), (1, 10, "user", "> never said\nhm"), (2, 3, "user", "> Use sorted.\nother thread"), (2, None, "user", "> x"), (None, 1, "user", "y"), (1, 0, "user", "How do I sort a list?\n\nAnd is it stable?"),
    ]
    df = spark.createDataFrame([(*r, "z", 3) for r in rows], "conv_id long, turn long, role string, text string, thread string, position int")
    got = quote_linking.reply_conversations(df)
    by = {(r["conv_id"], r["turn"]): r for r in got.collect()}
    assert got.count() == len(rows)
    assert by[1, 1]["text"] == "Use sorted.\nYes." and (by[1, 1]["parent_turn"], by[1, 1]["link"], by[1, 1]["n_quotes"], by[1, 1]["n_linked"]) == (0, "quote", 2, 2)
    assert by[1, 5]["text"] == "Thanks" and (by[1, 5]["parent_turn"], by[1, 5]["n_quotes"], by[1, 5]["n_linked"]) == (1, 2, 2)
    assert (by[1, 7]["parent_turn"], by[1, 7]["link"]) == (0, "quote")
    assert (by[1, 9]["parent_turn"], by[1, 9]["link"], by[1, 9]["text"]) == (7, "previous", None)
    assert (by[1, 10]["parent_turn"], by[1, 10]["link"], by[1, 10]["n_linked"]) == (9, "previous", 0)
    assert (by[2, 3]["parent_turn"], by[2, 3]["link"]) == (None, None)
    assert by[2, None]["position"] is None and by[None, 1]["parent_turn"] is None
    assert [(by[1, t]["branch"], by[1, t]["position"]) for t in (0, 1, 5, 7, 9, 10)] == [(0, 0), (0, 1), (0, 2), (7, 1), (7, 2), (7, 3)]
    assert quote_linking.reply_conversations(df.limit(0)).count() == 0


def test_partial_and_wrapped_quotes_are_linked(spark):
    source = "First part here.\n\nSecond part\nof three lines\nends now.\n\nThird one. It has a long second sentence. And a last."
    rows = [
        (0, source), (1, "unrelated"), (2, "> First part here.\n>\n> Second part\n> of three lines\n> ends now.\na"), (3, "> Second part\n> of three lines\nb"), (4, "> It has a long second sentence.\nc"),
        (5, "> Third one. It has a\n> long second sentence.\nd"), (6, "> Third one. But all the rest of this passage was never said by anyone\ne"), (7, "It has a long second sentence."), (8, "> Third one. It has a long second sentence.\nf"),
    ]
    df = spark.createDataFrame([(1, t, "user", x) for t, x in rows], "conv_id long, turn long, role string, text string")
    got = {r["turn"]: (r["parent_turn"], r["link"], r["n_linked"]) for r in quote_linking.reply_conversations(df).collect()}
    assert all(got[t] == (0, "quote", 1) for t in (2, 3, 4, 5, 8)), got
    assert got[6] == (5, "previous", 0)


def test_reply_trees_are_brute_force(spark):
    rows, want = [], {}
    for thread in range(4):
        turns = sorted(RNG.sample(range(6000), 500))
        parent = {t: None if i == 0 else turns[i - 1] if thread == 0 or RNG.random() < 0.5 else RNG.choice(turns[:i]) for i, t in enumerate(turns)}
        for i, t in enumerate(turns):
            before = turns[i - 1] if i else None
            rows.append((thread, t, before, i, None if parent[t] == before and RNG.random() < 0.5 else parent[t]))
            up = want.get((thread, parent[t]))
            want[thread, t] = (t if up is None or parent[t] != before else up[0], 0 if up is None else up[1] + 1)
    df = spark.createDataFrame(rows, "thread long, turn long, previous long, position long, quoted long")
    assert {(r["thread"], r["turn"]): (r["branch"], r["position"]) for r in quote_linking.reply_tree(df).collect()} == want


def test_a_line_said_often_is_met_once(spark):
    rows = [(t, "user", "ok" if t % 2 else f"> ok\nanswer {t}") for t in range(3000)]
    df = spark.createDataFrame([(1, *r) for r in rows], "conv_id long, turn long, role string, text string")
    links = quote_linking.quote_links(df.select(F.col("conv_id").alias("thread"), "turn", "text"))
    assert sorted((r["turn"], r["source_turn"]) for r in links.collect()) == [(t, t - 1) for t in range(2, 3000, 2)]


def test_long_threads_are_numbered_by_bucket(spark):
    turns = sorted(RNG.sample(range(9000), 3000))
    df = spark.createDataFrame([(1, t) for t in turns + turns[:5]], "thread long, turn long")
    got = sorted((r["turn"], r["previous"], r["position"]) for r in quote_linking.numbered_turns(df).collect())
    assert got == [(t, turns[i - 1] if i else None, i) for i, t in enumerate(turns)]


def test_licences(spark):
    rows = [
        (1, "a/LICENSE", "MIT License\n\nPermission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction"),
        (2, "a/b/c.py", "code"), (3, "a/b/d.py", "# This work is licensed under the GNU General Public License, version 3.\ncode"), (4, "x/y.py", "code"), (5, "a/b/e/COPYING", "Licensed under the Apache License, Version 2.0."),
        (6, "a/b/e/f/g.py", "code"), (7, "top.py", None), (8, None, "code"), (9, "a/z.py", "the license of driving is what they talked about for a while with copyright lawyers"), (2, "a/b/c.py", "code"), (10, "ab/q.py", "code"), (11, "p/r.txt", "x\n" * 500 + "Released under the MIT License."),
    ]
    df = spark.createDataFrame([(*r, "e") for r in rows], "doc_id long, path string, text string, license string")
    got = license_scan.scan_licenses(df, path=F.col("path"))
    by = {r["doc_id"]: (r["license"], r["origin"], r["from_folder"]) for r in got.collect()}
    assert got.count() == len(rows)
    assert by == {1: ("MIT", "own", None), 2: ("MIT", "directory", "a"), 3: ("GPL-3.0", "own", None), 4: (None, None, None), 5: ("Apache-2.0", "own", None), 6: ("Apache-2.0", "directory", "a/b/e"), 7: (None, None, None), 8: (None, None, None), 9: ("MIT", "directory", "a"), 10: (None, None, None), 11: ("MIT", "own", None)}
    assert license_scan.scan_licenses(df.limit(0), path=F.col("path")).count() == 0


def test_cosine_is_brute_force():
    import math

    t = license_scan.Templates(license_scan.TEMPLATES)
    vectors = [(n, license_scan.terms(x)) for n, xs in sorted(license_scan.TEMPLATES.items()) for x in xs]
    weigh = lambda v: {k: t._weight(k, n) for k, n in v.items()}
    for text in ("Licensed under the Apache License", "all rights are reserved here", "GNU license version 3 or 2"):
        v = weigh(license_scan.terms(text))
        best = max(sum(v[k] * w[k] for k in v if k in w) / math.sqrt(sum(x * x for x in v.values()) * sum(x * x for x in w.values())) for w in (weigh(u) for _, u in vectors))
        assert t.best(text)[1] == pytest.approx(best)


def test_pipeline_is_its_stages(spark):
    import corpus_pipeline
    from graphdigest.plans.lineage import shared_folder

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    folder = f"{shared_folder(spark)}/test-{uuid.uuid4().hex}"
    rows = {r["doc_id"]: r["text"] for r in docs.collect()}
    before = set(rows)
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, SMALL)
        out.write.parquet(f"{folder}/{i}")
        out = spark.read.parquet(f"{folder}/{i}")
        if i < len(corpus_pipeline.STAGES) - 1:
            assert out.columns == docs.columns
            docs = out
            now = {r["doc_id"] for r in docs.collect()}
            assert now <= before
            if i == 2:  # what went linked to what stayed
                sets = {d: shingles(rows[d]) for d in before}
                stays = [d for d in now]
                for d in before - now:
                    assert any(5 * len(sets[d] & sets[e]) >= 4 * len(sets[d] | sets[e]) for e in before if e < d)
                for x, d in enumerate(stays):
                    assert not any(sets[d] and 5 * len(sets[d] & sets[e]) >= 4 * len(sets[d] | sets[e]) for e in stays[x + 1 :])
            if i == 3:
                items = [r["text"] for r in spark.read.parquet(f"{SMALL}/benchmark.parquet").collect()]
                assert {d for d in before if any(t in rows[d] for t in items)} == before - now
            before = now
    assert {r["doc_id"] for r in out.collect()} == before
    whole = corpus_pipeline.run(spark, SMALL)
    assert sorted(map(tuple, whole.collect())) == sorted(map(tuple, out.collect()))
