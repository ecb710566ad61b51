"""WARC, personal data, mixing, tool calls, Jaccard join and the pipeline."""

import hashlib
import json
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from elimpart.llm import chat_tools, components, jaccard_join, mixing, pii, queries, toxicity, warc
from elimpart.llm.storage import shared_folder

DATA = "/root/testdata/sf0.001"


# --- WARC

def test_warc_equals_sql(spark):
    import duckdb

    con = duckdb.connect()
    con.execute(f"CREATE VIEW pages AS SELECT * FROM '{DATA}/pages.parquet'")
    got = con.execute(queries.oracle_sql()["op5_warc"])
    names = [c[0] for c in got.description]
    assert Counter(tuple(r[n] for n in names) for r in queries.op5_warc(spark, DATA).collect()) == Counter(got.fetchall())


def test_warc_odd_rows_and_payloads(spark):
    rows = [(1, "http://a/\n x", "hé"), (2, None, "hé"), (3, "u", None), (4, "u", ""), (4, "u", ""), (None, "u", "hé"), (7, "u", "z" * 400_000)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    made = warc.write(warc.resolve(pages), shared_folder(spark), roll=500)
    made = spark.createDataFrame(made.collect(), made.schema)
    assert made.count() > 1 and made.agg(F.sum("records")).head()[0] == 7
    back = warc.read(made).collect()
    kind = Counter((r["page_id"], r["record_type"], r["refers_to"], r["payload_bytes"]) for r in back)
    assert kind == Counter({(1, "revisit", 2, 3): 1, (2, "response", None, 3): 1, (None, "revisit", 2, 3): 1, (3, "revisit", 4, 0): 1, (4, "response", None, 0): 2, (7, "response", None, 400_000): 1})
    assert {bytes(r["payload"]) for r in back if r["record_type"] == "response"} == {"hé".encode(), b"", b"z" * 400_000}
    assert warc.round_trip(pages.limit(0)).count() == 0


def test_warc_detects_damage():
    import io

    good = warc.record(1, "u", b"payload", None)
    assert warc.payload_of(*warc.parse(good)) == (b"payload", 7)
    with pytest.raises(ValueError):
        warc.parse(good.replace(b"payload", b"pAyload"))
    with pytest.raises(ValueError):
        warc.parse(good[:-5])
    data = warc.member(good) * 3
    assert list(warc.members(io.BytesIO(data))) == [good] * 3
    with pytest.raises(ValueError):
        list(warc.members(io.BytesIO(data[:-4])))


# --- personal data

def luhn(d):
    total = 0
    for i, c in enumerate(reversed(d)):
        v = int(c) * (1 + i % 2)
        total += v - 9 if v > 9 else v
    return total % 10 == 0


def brute_spans(t):
    t = t or ""
    out = [("email", *m.span()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    out += [("ip", *m.span()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(p) <= 255 for p in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t):
        d = re.sub("[^0-9]", "", m[0])
        if 16 <= len(d) <= 19 and luhn(d):
            out.append(("card", *m.span()))
    out += [("phone", *m.span()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 8 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
    return out


def test_personal_data_equals_brute_force(spark):
    r = np.random.default_rng(4)
    made = ["".join(r.choice(list("a1.@-+ (é9\n5"), int(r.integers(0, 80)))) for _ in range(600)]
    made += [None, "", "a.b@c.d_e@f.g", "x@y.z.@q.w", "4111 1111 1111 1111", "4111-1111-1111-1112", "1.2.3.4.5.6.7.8", "256.1.1.1", "00012.0.0.255", "+1 (499) 555-6503", "é 10.0.0.1"]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(made)], "doc_id long, text string").unionByName(spark.read.parquet(f"{DATA}/documents.parquet").select((F.col("doc_id") + 10_000).alias("doc_id"), "text"))
    got = {r["doc_id"]: r for r in pii.digest(pii.find(docs)).collect()}
    for row in docs.collect():
        spans = brute_spans(row["text"])
        mine = got[row["doc_id"]]
        assert mine["base_sha256"] == hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in spans).encode()).hexdigest(), row["text"]
        assert [mine[f"n_{k}"] for k in ("email", "ip", "card", "phone")] == [sum(s[0] == k for s in spans) for k in ("email", "ip", "card", "phone")]


def test_personal_data_long_runs_take_no_stack(spark):
    rows = [(1, "1" * 100_000), (2, "1 " * 60_000), (3, "a." * 60_000 + "@b"), (4, "x@" + "a." * 60_000 + "b"), (5, "+1" + "-1" * 60_000), (6, "1." * 60_000)]
    got = {r["doc_id"]: r["n_email"] for r in pii.digest(pii.find(spark.createDataFrame(rows, "doc_id long, text string"))).collect()}
    assert got[4] == 1 and got[3] == 0


def test_added_kinds_and_redaction(spark):
    text = "pay to my bank account GB82 WEST 1234 5698 7654 32, not GB83 WEST 1234 5698 7654 32; social security 123-45-6789, part 123-45-6780; mail a@b.co or +1 499 555 6503"
    docs = spark.createDataFrame([(1, text, 5, "kept"), (2, None, 0, "kept")], "doc_id long, text string, n_chars long, pii string")
    kinds = [x["kind"] for x in pii.find(docs).filter("doc_id = 1").head()["pii"]]
    assert kinds.count("iban") == 1 and kinds.count("ssn") >= 1
    out = {r["doc_id"]: r for r in pii.redact(docs).collect()}
    assert out[1]["text"].count("[IBAN]") == 1 and "[EMAIL]" in out[1]["text"] and "[PHONE]" in out[1]["text"] and "a@b.co" not in out[1]["text"]
    assert out[1]["n_chars"] == len(out[1]["text"]) and out[2]["text"] is None and out[1]["pii"] == "kept"


# --- mixing

def fill(sizes, weights):
    """Shares by weight, capped at three times the size, the excess shared again."""
    target, left, open_ = {}, float(sum(sizes.values())), set(sizes)
    while open_:
        total = sum(weights[s] for s in open_)
        full = {s for s in open_ if 3 * sizes[s] <= left * weights[s] / total}
        if not full:
            return target | {s: left * weights[s] / total for s in open_}
        for s in full:
            target[s] = 3.0 * sizes[s]
        left -= sum(3 * sizes[s] for s in full)
        open_ -= full
    return target


@pytest.mark.parametrize("sizes", [{"a": 10, "b": 1000, "c": 5, None: 3}, {"a": 7}, {"a": 0, "b": 5, "c": 1}, {"a": 100, "b": 100, "c": 100, "d": 1}])
def test_targets_equal_repeated_sharing(spark, sizes):
    rows = spark.createDataFrame(list(sizes.items()), "source string, source_size long")
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    want = fill(sizes, {s: 1 + i % 3 for i, s in enumerate(names)})
    assert {r["source"]: r["target"] for r in mixing.targets(rows).collect()} == pytest.approx(want)


@pytest.mark.parametrize("n", [1, 2, 3, 10, 101])
def test_permutation_is_one(spark, n):
    got = spark.range(n).select(mixing.permuted(F.col("id"), F.lit(n).cast("long"), F.lit(9)).alias("x")).collect()
    assert sorted(r["x"] for r in got) == list(range(n))


def test_mix_meets_targets(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = queries.op8_mix_sources(spark, "/root/testdata/sf0.01").collect()
    assert sorted(map(tuple, rows)) == sorted(map(tuple, queries.op8_mix_sources(spark, "/root/testdata/sf0.01").collect()))
    size = {r["doc_id"]: len(re.findall(r"[^\x20\x09-\x0D]+", r["text"])) for r in docs.collect()}
    by = {}
    for r in rows:
        assert r["size"] == size[r["doc_id"]] and r["taken"] <= 3 * r["size"]
        got = by.setdefault(r["source"], [0, r["target"]])
        got[0] += r["taken"]
    assert len(rows) == len(size) and all(abs(a - b) <= 0.03 * b + 2 * mixing.BLOCK for a, b in by.values())


def test_mix_odd_rows(spark):
    rows = [(1, None, "a"), (2, "", "a"), (3, "w " * 500, None), (3, "w " * 500, None), (4, "x y", "b"), (None, "z " * 300, "b")]
    docs = spark.createDataFrame([(*r, 9) for r in rows], "doc_id long, text string, source string, size int")
    out = mixing.mix(docs).collect()
    assert len(out) == 6 and all(r["taken"] <= 3 * r["size"] for r in out) and sum(r["taken"] for r in out) > 0
    assert mixing.mix(docs.limit(0)).count() == 0 and mixing.mix(docs.filter("doc_id < 3")).agg(F.sum("taken")).head()[0] == 0


def test_mixed_blocks_hold_the_words_taken(spark):
    docs = spark.read.parquet(f"{DATA}/documents.parquet")
    words = mixing.mixed_blocks(docs).select(F.sum(F.size(F.split("words", " ")))).head()[0]
    assert words == mixing.mix(docs).agg(F.sum("taken")).head()[0]


def test_mix_carries_every_row_its_own_text(spark):
    rows = [(1, None, "a"), (2, "", "a"), (3, "w " * 500, None), (3, "w " * 500, None), (3, "v " * 400, None), (None, "z " * 300, "b")]
    out = mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, source string"), carry=("text",)).collect()
    assert Counter((r["doc_id"], r["text"], r["source"]) for r in out) == Counter(rows)
    assert all(r["size"] == len((r["text"] or "").split()) for r in out)


# --- tool calls

def test_linking_order_and_validation(spark):
    call = "conv_id string, call_id string, turn long, tool string, arguments string, needs array<string>"
    calls = spark.createDataFrame(
        [("c", "1", 0, "respond", '{"prompt": "hi \\"x\\"", "system":"s"}', []), ("c", "2", 1, "respond", '{"system":"s","prompt":"p"}', ["1"]), ("c", "3", 2, "respond", '{"prompt": 5}', ["2", "1"]), ("c", "4", 3, "other", "no json", ["5"]), ("c", "5", 4, "respond", "{}", ["4"]),
         ("c", "6", 5, "respond", '{"prompt":"p"}', ["9"]), ("c", "1", 7, "respond", '{"prompt":"later"}', []), (None, "1", 0, "respond", "{}", None), ("d", "1", 0, "respond", None, None)], call)
    results = spark.createDataFrame([("c", "1", 1, "r1"), ("c", "3", 9, "r3"), ("c", "x", 9, "orphan")], "conv_id string, call_id string, turn long, content string")
    out = {(r["conv_id"], r["call_id"]): r for r in chat_tools.link(calls, results).collect()}
    assert {k: out["c", k]["level"] for k in "123456"} == {"1": 0, "2": 1, "3": 2, "4": None, "5": None, "6": 0}
    assert [out["c", k]["valid"] for k in "12345"] == [True, True, False, False, False]
    assert out["c", "1"]["copies"] == 2 and out["c", "1"]["linked"] and not out["c", "2"]["linked"]
    assert not out["c", "x"]["is_call"] and len(out) == 8
    one = json.loads(out["c", "1"]["json"])
    assert one == {"arguments": {"prompt": 'hi "x"', "system": "s"}, "call_id": "1", "name": "respond", "result": "r1"}
    assert out["c", "2"]["json"].startswith('{"arguments":{"prompt":"p","system":"s"},"call_id":"2"')
    assert chat_tools.link(calls.limit(0), results.limit(0)).count() == 0


def test_long_chain_of_calls(spark):
    calls = spark.createDataFrame([("c", str(i), i, "respond", '{"prompt":"p"}', [str(i - 1)]) for i in range(70)], "conv_id string, call_id string, turn long, tool string, arguments string, needs array<string>")
    out = chat_tools.link(calls, spark.createDataFrame([], "conv_id string, call_id string, turn long, content string")).collect()
    assert all(r["level"] == int(r["call_id"]) for r in out)


def test_plain_conversations(spark):
    c = spark.read.parquet(f"{DATA}/conversations.parquet")
    out = queries.op9_tool_calls(spark, DATA).collect()
    rows = {(r["conv_id"], r["turn"]): r for r in c.collect()}
    users = [k for k, r in rows.items() if r["role"] == "user"]
    assert sum(r["is_call"] for r in out) == len(users) and all(r["valid"] for r in out if r["is_call"])
    assert sum(r["linked"] for r in out) == sum((a, t + 1) in rows and rows[a, t + 1]["role"] == "assistant" for a, t in users)


# --- Jaccard join

def shingles(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    return {tuple(w[i : i + 4]) for i in range(len(w) - 3)} if len(w) >= 4 else ({tuple(w)} if w else set())


def brute_join(rows):
    sets = [(d, shingles(t)) for d, t in rows]
    top = list(range(len(sets)))

    def find(x):
        while top[x] != x:
            x = top[x]
        return x

    for i, (_, a) in enumerate(sets):
        for j in range(i):
            b = sets[j][1]
            if a and b and 100 * len(a & b) >= 85 * len(a | b):
                top[find(i)] = find(j)
    least = {}
    for i, (d, _) in enumerate(sets):
        if d is not None:
            least[find(i)] = min(least.get(find(i), d), d)
    return Counter((d, len(s), least.get(find(i), d) if s else d) for i, (d, s) in enumerate(sets))


def near_copies(seed, n=260):
    """Originals, copies with some words changed, chains of copies, short texts, shared passages."""
    r = np.random.default_rng(seed)
    word = lambda: f"w{r.integers(0, 4000)}"
    passage = " ".join(word() for _ in range(40))
    rows, base = [], [[word() for _ in range(int(r.choice([3, 5, 8, 14, 25, 60, 200])))] for _ in range(25)]
    for i in range(n):
        w = list(base[int(r.integers(0, len(base)))])
        for _ in range(int(r.integers(0, 1 + len(w) // 16 + (i % 3)))):
            w[int(r.integers(0, len(w)))] = word()
        rows.append((i, " ".join(w) + (f" {passage}" if i % 7 == 0 else "")))
    return rows + [(900, None), (901, ""), (902, " \n"), (5, rows[5][1]), (5, rows[5][1]), (None, rows[9][1])]


@pytest.mark.parametrize("seed", range(3))
def test_join_equals_brute_force(spark, seed, monkeypatch):
    rows = near_copies(seed)
    if seed:  # also with rounds of nearest pairs, and with buckets cut into blocks
        monkeypatch.setattr(jaccard_join, "FEW_PAIRS", 0)
        monkeypatch.setattr(jaccard_join, "BLOCK", 7)
    docs = spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, node string")
    assert Counter(map(tuple, jaccard_join.join(docs).collect())) == brute_join(rows)


@pytest.mark.parametrize("seed", range(20))
def test_allocation_loses_no_pair(seed):
    """Any two sets that link have a key in common that one of them looks up."""
    import pyarrow as pa

    from elimpart.llm.textbytes import Texts

    r = np.random.default_rng(seed)
    n = int(r.choice([4, 6, 7, 9, 13, 20, 40, 150]))
    a = [f"v{r.integers(0, 10**6)}" for _ in range(n + 3)]
    values = [" ".join(a)]
    for _ in range(60):
        b = list(a)
        for _ in range(int(r.integers(0, 3 + n // 30))):
            at = int(r.choice([0, len(b) - 1, r.integers(0, len(b))]))
            b = b[:at] + ([] if r.random() < 0.5 else [f"z{r.integers(0, 99)}"]) + b[at + (r.random() < 0.7) :]
        values.append(" ".join(b))
    sets = jaccard_join.Sets(Texts(pa.array(values)))
    plan = jaccard_join.Allocation(sets)
    key, who, looks = plan.rows(plan.wide())
    every, looked = {}, {}
    for k, w, x in zip(key.tolist(), who.tolist(), looks.tolist()):
        every.setdefault(w, set()).add(k)
        if x:
            looked.setdefault(w, set()).add(k)
    words = [shingles(v) for v in values]
    for i in range(len(values)):
        for j in range(i):
            if 100 * len(words[i] & words[j]) >= 85 * len(words[i] | words[j]) > 0:
                assert (looked[i] & every[j]) and (looked[j] & every[i])


def test_one_of_each(spark):
    rows = near_copies(5, 120)
    docs = spark.createDataFrame([(*r, i % 2) for i, r in enumerate(rows)], "doc_id long, text string, extra int")
    kept = jaccard_join.one_of_each(docs)
    groups = {}
    for d, n, c in brute_join(rows):
        groups.setdefault(c if n else ("empty", d), set()).add(d)
    want = Counter(min(x for x in g if x is not None) for g in groups.values())
    assert kept.columns == docs.columns and Counter(r["doc_id"] for r in kept.collect()) == want
    assert jaccard_join.one_of_each(docs.limit(0)).count() == 0


@pytest.mark.parametrize("seed", range(3))
def test_components(spark, seed):
    r = np.random.default_rng(seed)
    pairs = [(int(a), int(b)) for a, b in r.integers(0, 60, (45, 2))] + [(k, k + 1) for k in range(100, 130)]
    got = {x["node"]: x["root"] for x in components.components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    top = {}
    find = lambda x: x if top.setdefault(x, x) == x else find(top[x])
    for a, b in pairs:
        if a != b:
            x, y = find(a), find(b)
            top[max(x, y)] = min(x, y)
    assert got == {v: find(v) for v in top}


def test_components_of_links_in_many_tasks(spark, monkeypatch):
    """Every link in a task of its own: nothing shrinks before the rounds."""
    monkeypatch.setattr(components, "_stars", lambda batches: iter(batches))
    r = np.random.default_rng(8)
    pairs = [(2, 4), (3, 7), (4, 7), (1, 3), (2, 9), (7, 9)] + [(int(a), int(b)) for a, b in r.integers(100, 400, (290, 2))] + [(k, k + 1) for k in range(1000, 1100)]
    got = {x["node"]: x["root"] for x in components.components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    top = {}
    find = lambda x: x if top.setdefault(x, x) == x else find(top[x])
    for a, b in pairs:
        if a != b:
            x, y = find(a), find(b)
            top[max(x, y)] = min(x, y)
    assert got == {v: find(v) for v in top} and got[9] == 1


# --- pipeline

def test_pipeline_stages(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{DATA}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "ngram_jaccard", "decontamination", "pii", "mixing"]
    toxic = {r["doc_id"] for r in spark.read.parquet(f"{DATA}/labels.parquet").filter("toxic = 1").collect()}
    a = corpus_pipeline.drop_toxic(spark, docs, DATA)
    left = {r["doc_id"] for r in a.collect()}
    # eleven labelled toxic documents are few to learn from; tests of the operator hold its recall on more
    assert a.columns == docs.columns and len(left & toxic) <= 0.5 * len(toxic) and len(left) >= 0.8 * (docs.count() - len(toxic))
    model = toxicity.fit(docs, spark.read.parquet(f"{DATA}/labels.parquet"))
    assert left == {r["doc_id"] for r in toxicity.grade(docs, model).filter("not rejected").collect()}
    b = corpus_pipeline.drop_near_copies(spark, docs, DATA)
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    assert Counter(r["doc_id"] for r in b.collect()) == Counter({c for _, _, c in brute_join(rows)})
    c = corpus_pipeline.drop_benchmark(spark, docs, DATA)
    hit = {r["doc_id"] for r in queries.op1_decontaminate(spark, DATA).filter("contaminated").collect()}
    assert {r["doc_id"] for r in c.collect()} == {d for d, _ in rows} - hit
    d = corpus_pipeline.mask_personal_data(spark, docs, DATA)
    assert d.count() == docs.count() and pii.digest(pii.find(d)).agg(F.sum(F.col("n_email") + F.col("n_card"))).head()[0] == 0
    e = corpus_pipeline.run(spark, DATA)
    assert {"doc_id", "source", "taken"} <= set(e.columns) and 0 < e.count() < docs.count()


def test_pipeline_returns_masked_texts(spark):
    import corpus_pipeline

    out = corpus_pipeline.run(spark, DATA)
    given = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{DATA}/documents.parquet").collect()}
    got = {r["doc_id"]: r["text"] for r in out.collect()}
    assert all(t for t in got.values()) and any(t != given[d] for d, t in got.items())
    assert pii.digest(pii.find(out.select("doc_id", "text"))).agg(F.sum(F.col("n_email") + F.col("n_card"))).head()[0] == 0
