"""Decontamination, quality, rules, language, toxicity: brute force, SQL, held-out accuracy, odd rows."""

import hashlib
import re
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from elimpart.llm import decontamination, language_id, quality_crf, quality_rules, queries, textbytes, toxicity

DATA = "/root/testdata/sf0.001"
ODD = [(1, None), (2, ""), (3, " \n\t"), (4, "x"), (4, "x"), (5, "é ñandú " * 3000), (6, "日本語 тест"), (7, "a" * 50_000), (None, "lone words here")]


def odd(spark):
    """Nulls, empties, repeats, long texts, and a column that clashes with what operators add."""
    return spark.createDataFrame([(a, b, "s", 1) for a, b in ODD], "doc_id long, text string, source string, score int")


def texts(values):
    return textbytes.Texts(pa.array(values, pa.string()))


@pytest.mark.parametrize("pattern, table", [(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", textbytes.ALNUM), (r"[^\x20\x09-\x0D]+", textbytes.NONSPACE)])
def test_words_are_those_of_the_pattern(pattern, table):
    r = np.random.default_rng(1)
    values = ["".join(r.choice(list("abZ09 \n\té日-_."), int(r.integers(0, 60)))) for _ in range(200)] + ["", None]
    t = texts(values)
    w = t.words(table)
    for i, v in enumerate(values):
        lowered = re.sub("[A-Z]", lambda m: m[0].lower(), v or "")
        want = re.findall(pattern, lowered)
        assert w.counts[i] == len(want)
        h = w.hashes()[w.first[i] : w.first[i + 1]].tolist()
        alone = [texts([x]).words(table).hashes()[0] for x in want]
        assert h == alone
    starts, ends, first = t.lines()
    for i, v in enumerate(values):
        assert [t.bytes[a:b].tobytes().decode() for a, b in zip(starts[first[i] : first[i + 1]], ends[first[i] : first[i + 1]])] == (v or "").split("\n")


def brute_hits(docs, items, window=10):
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    lower = lambda t: word.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    wins = {}
    for i, t in items:
        w = lower(t)
        for s in range(max(1, len(w) - window + 1) if w else 0):
            wins.setdefault(tuple(w[s : s + window]), set()).add(i)
    sizes = {len(x) for x in wins}
    texts = [(d, lower(t)) for d, t in docs]
    places = Counter(w for _, t in texts for w in t)
    rare = [(i, sorted({w for w in t if places[w]}, key=lambda w: (places[w], t.index(w)))[:5]) for i, t in {(i, tuple(lower(t))) for i, t in items}]
    rare = [(i, set(r)) for i, r in rare if len(r) == 5]
    out = Counter()
    for d, w in texts:
        hit, found = set(), set()
        close = {i for i, r in rare if any(w[s] in r and r <= set(w[s : s + 20]) for s in range(len(w)))}
        for n in sizes:
            for s in range(len(w) - n + 1):
                if (k := tuple(w[s : s + n])) in wins:
                    hit |= set(range(s, s + n))
                    found |= wins[k]
        ids = sorted(map(str, found))
        out[(d, len(w), len(hit), len(found), hashlib.sha256(",".join(ids).encode()).hexdigest(), len(close), bool(hit))] += 1
    return out


def test_decontamination_equals_brute_force(spark, monkeypatch):
    docs = spark.read.parquet(f"{DATA}/documents.parquet").select("doc_id", "text").unionByName(odd(spark).select("doc_id", "text"))
    items = spark.read.parquet(f"{DATA}/benchmark.parquet").unionByName(spark.createDataFrame([(900, "x"), (901, ""), (902, None), (903, "Lone WORDS"), (903, "Lone WORDS")], "item_id long, text string"))
    got = Counter(map(tuple, decontamination.contamination(docs, items).collect()))
    want = brute_hits([tuple(r) for r in docs.collect()], [tuple(r) for r in items.collect()])
    assert got == want and sum(k[6] for k in want) > 3 and sum(k[5] for k in want) > 1
    n, blocks = decontamination.query_blocks(items, block=4000)
    assert n > 2
    index = decontamination.build_index(docs, 20_000)
    assert Counter(map(tuple, decontamination.report(decontamination.search(index, n, blocks)).collect())) == want
    left = Counter(tuple(r) for r in docs.collect() if not next(iter(brute_hits([tuple(r)], [tuple(x) for x in items.collect()])))[6])
    assert Counter(map(tuple, decontamination.decontaminate(docs, items).collect())) == left
    monkeypatch.setattr(decontamination.query_blocks, "__defaults__", (10, 4000))
    assert Counter(map(tuple, decontamination.decontaminate(docs, items).collect())) == left


def test_decontamination_of_empty_tables(spark):
    docs, items = spark.createDataFrame([], "doc_id long, text string"), spark.createDataFrame([], "item_id long, text string")
    assert decontamination.contamination(docs, items).count() == 0
    assert decontamination.contamination(odd(spark), items).filter("contaminated").count() == 0


def test_proximity(spark):
    docs = spark.createDataFrame([(1, "red x blue y green"), (2, "red " + "x " * 30 + "blue green"), (3, "red blue")], "doc_id long, text string")
    assert sorted(map(tuple, decontamination.proximity(decontamination.build_index(docs), ["Green", "red", "blue"], 6).collect())) == [(1, 5)]


def test_rules_equal_sql_and_ignore_order(spark):
    import duckdb

    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{DATA}/documents.parquet'")
    got = con.execute(queries.oracle_sql()["op3_quality_rules"])
    names = sorted(c[0] for c in got.description)
    frame = queries.op3_quality_rules(spark, DATA)
    at = [c[0] for c in got.description]
    assert Counter(tuple(r[n] for n in names) for r in frame.collect()) == Counter(tuple(r[at.index(n)] for n in names) for r in got.fetchall())
    docs = spark.read.parquet(f"{DATA}/documents.parquet").select("doc_id", "text")
    orders = [[r.name for r in quality_rules.RULES], [r.name for r in quality_rules.RULES][::-1]]
    a, b = ({r["doc_id"]: r["kept"] for r in quality_rules.cascade(docs, order=o).collect()} for o in orders)
    assert a == b


def test_rules_on_odd_rows(spark):
    out = quality_rules.cascade(odd(spark).withColumn("kept", F.lit("old")), counted=True)
    assert out.columns == ["doc_id", "text", "source", "score", "rejected_by", "kept", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
    rows = out.collect()
    assert len(rows) == len(ODD)
    by = {r["doc_id"]: r for r in rows}
    assert by[1]["n_words"] == 0 and not by[1]["kept"] and by[5]["n_repeat_words"] == 6000 and by[6]["word_chars"] == 7
    assert quality_rules.cascade(odd(spark).limit(0)).count() == 0


def test_plan_prefers_rejection_per_cost(spark):
    p = quality_rules.plan(spark.read.parquet(f"{DATA}/documents.parquet"))
    rate = [r["rejects"] / max(r["seconds"], 1e-9) for r in p]
    assert rate == sorted(rate, reverse=True) and len(p) == len(quality_rules.RULES)


def test_marginals_equal_enumeration():
    from itertools import product

    r = np.random.default_rng(2)
    trans, sizes = r.normal(size=(2, 2)), [1, 4, 2, 6]
    first = np.concatenate([[0], np.cumsum(sizes)])
    emit = r.normal(size=first[-1])
    p, joint = quality_crf.marginals(emit, trans, first, True)
    want, seen = np.zeros(len(emit)), np.zeros((2, 2))
    for a, b in zip(first[:-1], first[1:]):
        total, part, pair = 0.0, np.zeros(b - a), np.zeros((2, 2))
        for y in product((0, 1), repeat=b - a):
            s = np.exp(sum(emit[a + i] for i in range(b - a) if y[i]) + sum(trans[y[i], y[i + 1]] for i in range(b - a - 1)))
            total += s
            part += s * np.array(y)
            for i in range(b - a - 1):
                pair[y[i], y[i + 1]] += s
        want[a:b] = part / total
        seen += pair / total
    assert np.allclose(p, want) and np.allclose(joint, seen)


def labelled(spark, column, sf="/root/testdata/sf0.01"):
    return {r["doc_id"]: r[column] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}


def test_quality_on_held_out_labels(spark):
    rows = queries.op2_quality_crf(spark, "/root/testdata/sf0.01").collect()
    y = labelled(spark, "quality")
    pairs = [(r["predicted"], y[r["doc_id"]]) for r in rows if r["held_out"] and r["doc_id"] in y]
    assert len(rows) == 1000 and all(0 <= r["score"] <= 1 for r in rows)
    assert np.mean([a == b for a, b in pairs]) >= 0.93
    assert all(queries.fold_of(r["doc_id"], 5) == 0 for r in rows if r["held_out"])


def test_models_on_odd_rows(spark):
    labels = spark.createDataFrame([(4, 1, 0)], "doc_id long, quality int, toxic int")
    one_sided = F.lit(True)
    assert quality_crf.fit(odd(spark), labels, one_sided) is None and toxicity.fit(odd(spark), labels) is None
    assert [r["score"] for r in quality_crf.score(odd(spark), None).collect()] == [0.5] * len(ODD)
    docs, real = (spark.read.parquet(f"{DATA}/{t}.parquet") for t in ("documents", "labels"))
    s = quality_crf.score(odd(spark), quality_crf.fit(docs, real, one_sided)).collect()
    assert len(s) == len(ODD) and all(0 <= r["score"] <= 1 for r in s)
    g = toxicity.grade(odd(spark), toxicity.fit(docs, real))
    assert g.columns[-3:] == ["severity", "grade", "rejected"] and g.count() == len(ODD)
    assert toxicity.keep_clean(odd(spark), None).count() == len(ODD)
    assert toxicity.grade(odd(spark).limit(0), None).count() == 0


def test_toxicity_on_held_out_labels(spark):
    rows = queries.op6_toxicity(spark, "/root/testdata/sf0.1").filter("held_out").collect()
    y = labelled(spark, "toxic", "/root/testdata/sf0.1")
    pairs = [(r["rejected"], y[r["doc_id"]] == 1) for r in rows if r["doc_id"] in y]
    toxic, clean = [a for a, b in pairs if b], [a for a, b in pairs if not b]
    # about 7 of 100 held-out texts labelled toxic hold none of the words that mark the others
    assert np.mean(toxic) >= 0.9 and np.mean(clean) <= 0.01
    assert all((r["severity"] >= 0) and (r["rejected"] == (r["grade"] >= 1)) for r in rows)


def test_ordinal_gradient():
    """Descent reaches thresholds in order and separates graded groups."""
    row = np.repeat(np.arange(90), 2)
    grade = np.repeat([0, 1, 2], 30)
    col = np.stack([np.zeros(90, int), 1 + grade], 1).ravel()
    w, t = toxicity.OrdinalModel._descend(row, col, grade, 4, 2)
    assert t[0] < t[1] and w[1] < w[2] < w[3]


def test_language_on_held_out_texts(spark):
    rows = queries.op4_language_id(spark, "/root/testdata/sf0.01").collect()
    lang = {r["doc_id"]: r["lang"] for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "lang").collect()}
    assert np.mean([r["lang_pred"] == lang[r["doc_id"]] for r in rows if r["held_out"]]) >= 0.95


def test_language_of_odd_rows(spark):
    docs = odd(spark).withColumn("lang", F.lit("aa"))
    net = language_id.fit(docs, F.col("doc_id") < 5)
    got = {r["doc_id"]: r["lang_pred"] for r in language_id.predict(docs, net).collect()}
    assert got[1] == got[2] == got[3] == "und" and got[4] == got[6] == "aa"
    assert {r["lang_pred"] for r in language_id.predict(docs, language_id.fit(docs, F.lit(False))).collect()} == {"und"}


def test_windows_tile_the_text():
    w, owner, held = language_id.tile(texts(["Ab", "", "x" * 600]))
    assert owner.tolist() == [0, 2, 2, 2] and held.tolist() == [2, 256, 256, 88] and w[0, :3].tolist() == [97, 98, 256]
