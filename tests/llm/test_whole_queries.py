"""Whole queries against plain versions of their methods, and every stage and operator on odd rows and clashing names."""

import json
import re
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from elimpart.llm import chat_tools, jaccard_join, language_id, mixing, pii, quality_crf, quality_rules, queries, textbytes, toxicity

DATA = "/root/testdata/sf0.001"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def lowered(b):
    return bytes(c + 32 if 65 <= c <= 90 else c for c in b)


def texts_of(spark, sf=DATA):
    return {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}


# --- op2: features, chain, share and curve in plain loops

def line_values(line):
    b = line.encode()
    words = [lowered(w.encode()) for w in WORD.findall(line)]
    n, per = len(words), max(len(words), 1)
    count = lambda chars: sum(c in chars.encode() for c in b)
    upper, lower, digit = (sum(a <= c <= z for c in b) for a, z in ((65, 90), (97, 122), (48, 57)))
    same = sum(w in words[max(0, i - 2) : i] for i, w in enumerate(words))
    own = [upper / max(upper + lower, 1), min(count("#*$%&<>{}[]=+~^\\@_") / per, 1), min(count("|\t") / per, 1), min(count("!?") / per, 1), same / per, digit / max(len(b), 1)]
    return [1, min(n, 40) / 40, len(b) == 0, min(len(b) / per, 20) / 20, bool(b) and b[-1:] in b".!?:", min(same, 10) / 10], own, len(b)


def plain_quality(text, field):
    rows = [line_values(x) for x in (text or "").split("\n")]
    none = [0.0] * 6
    x = np.array([a + own + (rows[i - 1][1] if i else none) + (rows[i + 1][1] if i + 1 < len(rows) else none) for i, (a, own, _) in enumerate(rows)], np.float32)
    emit, t = x @ field.w, field.trans
    forward = [np.array([0.0, emit[0]])]
    for e in emit[1:]:
        forward.append(np.array([np.logaddexp.reduce(forward[-1] + t[:, j]) + (e if j else 0) for j in (0, 1)]))
    back = [np.zeros(2)]
    for e in emit[:0:-1]:
        back.append(np.array([np.logaddexp.reduce(t[i] + back[-1] + np.array([0, e])) for i in (0, 1)]))
    good = [np.exp(a[0] + b[0] - np.logaddexp.reduce(a + b)) for a, b in zip(forward, back[::-1])]
    weight = [s for _, _, s in rows] if any(s for _, _, s in rows) else [1] * len(rows)
    q = float(np.clip(np.average(good, weights=weight), 1e-4, 1 - 1e-4))
    return 1 / (1 + np.exp(-(field.slope * np.log(q / (1 - q)) + field.shift)))


def test_quality_equals_plain_loops(spark):
    docs, labels = (spark.read.parquet(f"{DATA}/{t}.parquet") for t in ("documents", "labels"))
    field = quality_crf.fit(docs, labels, queries.fold(5) != 0)
    texts = texts_of(spark)
    rows = queries.op2_quality_crf(spark, DATA).collect()
    assert len(rows) == len(texts) and field.slope > 0
    for r in rows:
        assert r["score"] == pytest.approx(plain_quality(texts[r["doc_id"]], field), abs=1e-6)
        assert r["predicted"] == (r["score"] >= 0.3) and r["held_out"] == (queries.fold_of(r["doc_id"], 5) == 0)


def test_long_chains_train_in_pieces():
    """A text of many more lines than a piece counts with all of them."""
    values = ["\n".join(["a plain line of some words."] * 900), "\n".join(["### $$$ || 12 !!"] * 900), "fine words here.", "$$ ## ||"]
    x, size, first = quality_crf.line_features(textbytes.Texts(pa.array(values)))
    field = quality_crf.LineField(x.shape[1]).fit(x.astype(float), size, first, np.array([1, 0, 1, 0]))
    s = field.score(x, size, first)
    assert min(s[0], s[2]) > quality_crf.THRESHOLD > max(s[1], s[3])


# --- op4: the network in plain loops

def plain_language(text, net):
    if text is None or not any(c.isalpha() for c in text):
        return "und", 0.0
    b = list(lowered(text.encode()))
    total = np.zeros(len(net.labels))
    for at in range(0, len(b), language_id.LENGTH):
        window = b[at : at + language_id.LENGTH]
        held = len(window)
        x = net.embed[np.array(window + [256] * (language_id.LENGTH - held))]
        wide = net.filters.shape[0]
        top = np.max([np.tensordot(x[i : i + wide], net.filters, 2) for i in range(len(x) - wide + 1)], axis=0)
        z = np.maximum(top + net.bias, 0) @ net.out + net.shift
        total += held / len(b) * (z - z.max() - np.log(np.exp(z - z.max()).sum()))
    p = np.exp(total - total.max())
    return net.labels[int(p.argmax())], float(p.max() / p.sum())


def test_language_equals_plain_loops(spark):
    docs = spark.read.parquet(f"{DATA}/documents.parquet")
    net = language_id.fit(docs, queries.fold(3) != 1)
    texts = texts_of(spark)
    rows = queries.op4_language_id(spark, DATA).collect()
    assert len(rows) == len(texts)
    for r in rows:
        lang, score = plain_language(texts[r["doc_id"]], net)
        assert r["lang_pred"] == lang and r["score"] == pytest.approx(score, abs=1e-3)


def test_every_language_is_learned(spark):
    """A language with few texts among many of another is in the sample all the same."""
    rows = [(i, "the cat sat on the mat and went away " * 3, "en") for i in range(3000)] + [(10_000 + i, "zażółć gęślą jaźń i pójdź dalej " * 3, "pl") for i in range(30)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    net = language_id.fit(docs, F.lit(True), sample=200)
    assert net.labels == ["en", "pl"]
    assert {r["lang_pred"] for r in language_id.predict(docs.filter("lang = 'pl'"), net).collect()} == {"pl"}


# --- op6: features and thresholds in plain loops

def plain_toxicity(text, model):
    found = set()
    for w in re.findall(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lowered((text or "").encode())):
        found |= {bucket(w, 0)} | {bucket(w[:n], 1) for n in toxicity.PREFIXES if len(w) > n}
    z = sum(model.weights[b] for b in found)
    return 1 / (1 + np.exp(-np.clip(z - model.thresholds, -40, 40)))


def bucket(b, seed):
    """Bucket of some bytes, which may end inside a character."""
    t = textbytes.Texts(pa.array([""]))
    t.bytes, t.off = np.frombuffer(b, np.uint8), np.array([0, len(b)])
    return int(t.hashes(np.array([0]), np.array([len(b)]), seed)[0] % np.uint64(toxicity.BUCKETS))


def test_toxicity_equals_plain_loops(spark):
    docs, labels = (spark.read.parquet(f"{DATA}/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.fit(docs, labels, queries.fold(5) != 0)
    texts = texts_of(spark)
    rows = queries.op6_toxicity(spark, DATA).collect()
    assert len(rows) == len(texts) and (np.diff(model.thresholds) > 0).all()
    for r in rows:
        p = plain_toxicity(texts[r["doc_id"]], model)
        assert r["severity"] == pytest.approx(p.sum(), abs=1e-9) and r["grade"] == (p >= 0.5).sum() and r["rejected"] == (p[0] >= 0.5)


def test_given_grades_are_learned_in_order(spark):
    """Graded labels: the expected severity of unseen texts rises with their grade, and one weight vector serves all thresholds."""
    r = np.random.default_rng(3)
    bad = [f"vile{i}" for i in range(12)]
    rows = []
    for i in range(1200):
        g = int(r.integers(0, 4))
        words = [f"w{x}" for x in r.integers(0, 500, 30)] + [bad[int(x)] for x in r.choice(12, 3 * g, replace=False)]
        r.shuffle(words)
        rows.append((i, " ".join(words), g))
    docs = spark.createDataFrame([x[:2] for x in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(x[0], x[2]) for x in rows], "doc_id long, toxic int")
    model = toxicity.fit(docs, labels, F.col("doc_id") < 800)
    assert len(model.thresholds) == 3
    out = toxicity.grade(docs.filter("doc_id >= 800"), model).collect()
    by = {g: [x["severity"] for x in out if rows[x["doc_id"]][2] == g] for g in range(4)}
    means = [np.mean(by[g]) for g in range(4)]
    assert all(a + 0.3 < b for a, b in zip(means, means[1:])) and np.mean([rows[x["doc_id"]][2] == x["grade"] for x in out]) > 0.8


# --- op8: streams, draws, dealing, permutations and blocks in plain loops

def spark_hash(*values):
    h = 42
    for v in values:
        raw = v.encode() if isinstance(v, str) else v[0].to_bytes(4, "little", signed=True) if isinstance(v, tuple) else int(v).to_bytes(8, "little", signed=True)
        h = xxhash.xxh64_intdigest(raw, seed=h % (1 << 64)) if v is not None else h
    return h - (1 << 64) if h >> 63 else h


def permuted(x, n, key, rounds):
    for k in rounds:
        partner = (spark_hash(key, (k,)) % n - x) % n
        if spark_hash(key, (k,), max(x, partner)) % 2 == 1:
            x = partner
    return x


def shares(sizes):
    names = sorted(sizes, key=lambda s: (s is None, (s or "").encode()))
    target, left, open_ = {}, float(sum(sizes.values())), set(names)
    weight = {s: 1 + i % 3 for i, s in enumerate(names)}
    while open_:
        full = {s for s in open_ if 3 * sizes[s] <= left * weight[s] / sum(weight[x] for x in open_)}
        if not full:
            return names, target | {s: left * weight[s] / sum(weight[x] for x in open_) for s in open_}
        for s in full:
            target[s] = 3.0 * sizes[s]
        left -= sum(3 * sizes[s] for s in full)
        open_ -= full
    return names, target


def plain_mix(rows):
    """doc_id -> words taken, and the mix itself: (shard, slot) -> (source, words). rows: doc_id, text, source."""
    B, up = mixing.BLOCK, range(1, mixing.ROUNDS + 1)
    words = {d: WORD.findall(t or "") for d, t, _ in rows}
    sizes = Counter()
    for d, _, s in rows:
        sizes[s] += len(words[d])
    names, target = shares(sizes)
    key = lambda d, t: (spark_hash(str(d), spark_hash(t) if t is not None else 42), d)
    owner = {s: [d for d, t, x in sorted((r for r in rows if r[2] == s), key=lambda r: key(r[0], r[1])) for _ in words[d]] for s in names}
    text = {s: [w for d, t, x in sorted((r for r in rows if r[2] == s), key=lambda r: key(r[0], r[1])) for w in words[d]] for s in names}
    plan, low = {}, 0
    for i, s in enumerate(names, 1):
        want = int(np.floor(target[s] + 0.5))
        blocks = -(-sizes[s] // B)
        turns, rest = divmod(want, sizes[s]) if sizes[s] else (0, 0)
        held = lambda r: len(text[s][permuted(r, blocks, spark_hash((mixing.SEED,), (i,), turns), up) * B :][:B])
        extra, left = 0, rest
        while left > 0:
            cut, left, extra = left, left - held(extra), extra + 1
        plan[i] = (s, blocks, turns * blocks + extra, cut if extra else B, low)
        low += turns * blocks + extra
    drawn, counts = {}, {}
    for x in range(low):
        u = spark_hash((mixing.SEED,), x) % low
        i = next(i for i, (_, _, n, _, a) in plan.items() if a <= u < a + n)
        counts.setdefault(x // mixing.SHARD, Counter())[i] += 1
    seen, slots = Counter(), []
    for shard in sorted(counts):
        slot = 0
        for i in sorted(counts[shard]):
            for _ in range(counts[shard][i]):
                slots.append((shard, slot, i, seen[i]))
                seen[i] += 1
                slot += 1
    got = Counter(x[2] for x in slots)
    slots = [(a, b, i, permuted(r, got[i], spark_hash((mixing.SEED,), (i,), (-1,)), up) if got[i] > plan[i][2] else r) for a, b, i, r in slots]
    lacking = iter([(i, r) for i in plan for r in range(seen[i], plan[i][2])])
    spare = {x: next(lacking) for x in sorted((x for x in slots if x[3] >= plan[x[2]][2]), key=lambda x: (x[2], x[3]))}
    taken, out = Counter(), {}
    for x in slots:
        shard, slot, i, r = x
        i, r = spare.get(x, (i, r))
        s, blocks, n, cut, _ = plan[i]
        b = permuted(r % blocks, blocks, spark_hash((mixing.SEED,), (i,), r // blocks), up)
        size = cut if r == n - 1 else B
        taken.update(owner[s][b * B :][:B][:size])
        out[shard, slot] = (s, " ".join(text[s][b * B :][:B][:size]))
    return taken, out, target


def test_mix_equals_plain_loops(spark, monkeypatch):
    monkeypatch.setattr(mixing.draw, "__defaults__", (1, 100, mixing.SEED))
    monkeypatch.setattr(mixing, "SHARD", 100)
    docs = spark.read.parquet(f"{DATA}/documents.parquet")
    rows = [(r["doc_id"], r["text"], r["source"]) for r in docs.collect()]
    taken, slots, target = plain_mix(rows)
    got = queries.op8_mix_sources(spark, DATA).collect()
    assert {r["doc_id"]: r["taken"] for r in got} == {d: taken[d] for d, _, _ in rows}
    assert all(r["target"] == pytest.approx(target[r["source"]]) for r in got) and len({x[0] for x in slots}) > 2
    made = {(r["shard"], r["slot"]): (r["source"], r["words"]) for r in mixing.mixed_blocks(docs).collect()}
    assert made == slots


def test_small_sources_meet_their_targets(spark):
    rows = [(i, "w " * n, src) for i, (n, src) in enumerate([(20, "a"), (100, "b"), (100, "c"), (1, "e"), (63, None), (65, "g")] + [(200, "d")] * 100)]
    out = mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, source string"))
    for r in out.groupBy("source").agg(F.first("target").alias("target"), F.sum("taken").alias("taken"), F.max(F.col("taken") / F.col("size")).alias("most")).collect():
        assert abs(r["taken"] - r["target"]) <= 0.5 and r["most"] <= 3


def test_counts_of_a_shard_scatter_as_a_multinomial_draw(spark):
    plan = spark.createDataFrame([(1, 50_000, 50_000, 64, 0), (2, 150_000, 150_000, 64, 50_000)], "src int, blocks long, slots long, cut int, low long")
    n = [r["n"] for r in mixing.draw(spark, plan, 200_000, shard=1000).filter("src = 1").groupBy("shard").agg(F.count("*").alias("n")).collect()]
    assert len(n) == 200 and abs(np.mean(n) - 250) < 1e-9 and 0.7 < np.std(n) / np.sqrt(1000 * 0.25 * 0.75) < 1.3


# --- op9: JSON, schemas and chains in plain loops

CALL = "conv_id string, call_id string, turn long, tool string, arguments string, needs array<string>"
RESULT = "conv_id string, call_id string, turn long, content string"


def plain_canonical(text):
    try:
        v = json.loads(text, object_pairs_hook=lambda p: dict(p) if len({k for k, _ in p}) == len(p) else 1 / 0, parse_constant=lambda c: 1 / 0)
    except (ValueError, TypeError, ZeroDivisionError):
        return None
    return json.dumps(v, sort_keys=True, separators=(",", ":"), ensure_ascii=False) if isinstance(v, dict) else None


NESTED = ['{"a":{"x":"1"},"x":1}', '{"a":5,"b":{"a":"x"}}', '{"b":{"z":1,"y":[{"q":2,"p":null}]},"a":"t"}', '{"a":"{\\"x\\":1}"}', '{"a.b":1,"it\'s":"q","a":"\\"x\\": \\"y\\""}', '{"a":1} x', '{"a":1},{"a":2}', "[1]", '"a"', "", "{", '{"a":1,"a":2}', "{}", ' { "k" : [ 1 , true , "é\\u00e9\\n" ] } ', '{"A":1,"a":2,"0":3}', None, '{"a":NaN}', "12", "null"]


def test_canonical_json(spark):
    got = spark.createDataFrame([(i, t) for i, t in enumerate(NESTED)], "i int, t string").select("i", chat_tools.canonical(F.col("t")).alias("c")).collect()
    assert {r["i"]: r["c"] for r in got} == {i: plain_canonical(t) for i, t in enumerate(NESTED)}


def test_schemas_look_at_the_value_not_at_its_text(spark):
    schemas = {"f": {"a": ("string", True), "x": ("number", False), "it's": ("boolean", False), "o": ("object", False), "l": ("array", False)}}
    kinds = {"string": str, "number": (int, float), "boolean": bool, "object": dict, "array": list}

    def plain(text):
        if plain_canonical(text) is None:
            return False
        v = json.loads(text)
        fits = lambda k, x: isinstance(x, kinds[k]) and not (k == "number" and isinstance(x, bool))
        return all(k in schemas["f"] and fits(schemas["f"][k][0], x) for k, x in v.items()) and "a" in v

    rows = [*NESTED, '{"a":5,"x":1}', '{"a":"5","x":1.5}', '{"a":"s","x":"1"}', '{"a":"s","it\'s":true}', '{"a":"s","it\'s":"true"}', '{"a":"s","o":{},"l":[]}', '{"a":"s","o":[],"l":{}}', '{"x":{"a":"s"}}', '{"a":null}', '{"a":"s","y":1}']
    got = spark.createDataFrame([(i, t) for i, t in enumerate(rows)], "i int, t string").select("i", chat_tools.valid(F.lit("f"), F.col("t"), schemas).alias("v")).collect()
    assert {r["i"]: r["v"] for r in got} == {i: plain(t) for i, t in enumerate(rows)}


@pytest.mark.parametrize("seed", range(2))
def test_levels_equal_plain_walks(spark, seed):
    """Calls with none, one and several needs, missing ones, and some cycles."""
    r = np.random.default_rng(seed)
    n, needs = 120, {}
    for i in range(n):
        back = [int(x) for x in r.integers(max(0, i - 9), i, int(r.choice([0, 1, 1, 1, 2, 3])))] if i else []
        needs[str(i)] = [str(x) for x in back]
    for a, b in ((40, 55), (90, 91)):
        needs[str(a)].append(str(b))
        needs[str(b)].append(str(a))
    needs["7"].append("missing")

    def level(i, path=()):
        if i in path:
            return None
        deeper = [level(x, (*path, i)) for x in needs[i] if x in needs]
        return None if None in deeper else 1 + max(deeper, default=-1)

    calls = spark.createDataFrame([("c", i, int(i), "respond", '{"prompt":"p"}', w) for i, w in needs.items()], CALL)
    out = chat_tools.link(calls, spark.createDataFrame([], RESULT)).collect()
    assert {r["call_id"]: r["level"] for r in out} == {i: level(i) for i in needs}


def test_plain_conversations_equal_plain_loops(spark):
    rows = [r.asDict() for r in spark.read.parquet(f"{DATA}/conversations.parquet").collect()]
    by = {}
    for r in rows:
        by.setdefault((str(r["conv_id"]), r["turn"], r["role"]), []).append(r["text"])
    users = {(c, t): min(x or "" for x in v) for (c, t, role), v in by.items() if role == "user"}
    answers = {(c, t): min(x or "" for x in v) for (c, t, role), v in by.items() if role == "assistant"}
    dump = lambda v: json.dumps(v, separators=(",", ":"), ensure_ascii=False)
    want = Counter()
    for (c, t), text in users.items():
        level, at = 0, t - 2
        while (c, at) in users:
            level, at = level + 1, at - 2
        answer = answers.get((c, t + 1))
        want[c, f"call-{t}", "call", t, level, answer is not None, True, dump({"arguments": {"prompt": text}, "call_id": f"call-{t}", "name": "respond", "result": answer})] += 1
    for (c, t), text in answers.items():
        if (c, t - 1) not in users:
            want[c, f"call-{t - 1}", "orphan", None, None, False, False, dump({"arguments": None, "call_id": f"call-{t - 1}", "name": None, "result": text})] += 1
    for r in rows:
        if r["role"] not in ("user", "assistant"):
            want[str(r["conv_id"]), None, "message", r["turn"], None, False, False, dump({"content": r["text"], "role": r["role"]})] += 1
    got = Counter((r["conv_id"], r["call_id"], r["kind"], r["turn"], r["level"], r["linked"], r["valid"], r["json"]) for r in queries.op9_tool_calls(spark, DATA).collect())
    assert got == want


def test_long_and_repeated_results(spark):
    long = "x" * 2_000_000
    calls = spark.createDataFrame([("c", "1", 0, "respond", json.dumps({"prompt": long}), None)] * 3, CALL)
    results = spark.createDataFrame([("c", "1", 5, "later"), ("c", "1", 2, "b"), ("c", "1", 2, "a"), ("c", "1", 2, "a"), (None, "1", 0, "n"), ("c", None, 0, "n")], RESULT)
    (r,) = chat_tools.link(calls, results).collect()
    assert r["copies"] == 3 and r["result_turn"] == 2 and r["valid"] and json.loads(r["json"]) == {"arguments": {"prompt": long}, "call_id": "1", "name": "respond", "result": "a"}


# --- personal data: secrets

def test_secrets_need_a_word_before_them(spark):
    key = "04dbebab91ab85687d33eeaaf9ac699e1188f962"
    rows = [(1, f'token = "{key}" and so on'), (2, f"commit {key} is fine"), (3, "password: " + "a1" * 20), (4, "token " + "k7" * 200), (5, f"API_KEY={key[:30].upper()}")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    found = {r["doc_id"]: [x["kind"] for x in r["pii"]] for r in pii.find(docs).collect()}
    assert found == {1: ["secret"], 2: [], 3: [], 4: [], 5: ["secret"]}
    assert key not in pii.redact(docs.filter("doc_id = 1")).head()["text"]


# --- odd rows, clashing names, maps

ODD = [(1, None), (2, ""), (3, " \n\t"), (4, "x"), (4, "x"), (5, "é ñandú " * 3000), (None, "lone words here now"), (8, "lone words here now"), (None, None), (9, "one two three four five six"), (9, "one two three four five seven")]


def clashing(spark, *names):
    """Odd rows with a map column and columns that have the names operators use."""
    df = spark.createDataFrame([(a, b, "s", {"k": 1}) for a, b in ODD], "doc_id long, text string, source string, extra map<string,int>")
    return df.select("*", *[F.lit(7).alias(n) for n in names])


def test_rules_and_grades_replace_clashing_columns(spark):
    docs, labels = (spark.read.parquet(f"{DATA}/{t}.parquet") for t in ("documents", "labels"))
    out = quality_rules.cascade(clashing(spark, "kept", "n_words", "rejected_by"), counted=True)
    assert out.count() == len(ODD) and [c for c in out.columns if out.columns.count(c) > 1] == [] and dict(out.dtypes)["kept"] == "boolean"
    out = toxicity.grade(clashing(spark, "severity", "Grade", "rejected"), toxicity.fit(docs, labels))
    assert out.columns[-3:] == ["severity", "grade", "rejected"] and "Grade" not in out.columns and out.count() == len(ODD)


def test_every_rule_rejects_a_text_of_its_own(spark):
    words = [f"word{chr(97 + i % 26)}{i}" for i in range(400)]
    plain = " ".join(words)
    lines = "\n".join(f"{a} {b}" for a, b in zip(words[:60:2], words[1:60:2]))
    own = {
        "few_words": " ".join(words[:30]), "repeated_windows": " ".join(words[:9] * 20), "many_symbols": plain + " " + "# " * 400,
        "repeated_lines": lines + "\n" + "\n".join(["aside"] * 3 + [w for w in words[100:104] for _ in range(8)]), "odd_word_length": " ".join("x" * 30 + w for w in words[:80]),
    }
    docs = spark.createDataFrame([(i, t) for i, t in enumerate([plain, *own.values()])], "doc_id long, text string")
    for i, name in enumerate(["", *own]):
        by = [r.name for r in quality_rules.RULES if (lambda row: row["rejected_by"])(quality_rules.cascade(docs.filter(F.col("doc_id") == i), rules=(r,)).head())]
        assert by == ([name] if name else []), (name, by)


def test_stages_keep_any_columns(spark):
    import corpus_pipeline

    docs = clashing(spark, "node", "node_0", "root_0", "least_0", "spread_0", "__node", "size", "row", "pii", "severity", "n", "value")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, DATA)
        assert out.columns == docs.columns and dict(out.dtypes) == dict(docs.dtypes), name
        rows = out.collect()
        assert all(r["extra"] == {"k": 1} and r["node"] == 7 for r in rows), name
        assert stage(spark, docs.limit(0), DATA).count() == 0
        if name != "ngram_jaccard":
            assert len(rows) == len(ODD), name
    kept = Counter((r["doc_id"], r["text"]) for r in jaccard_join.one_of_each(docs).collect())
    # null and empty texts stay; of equal sets one row, the one with an id; five of six shingles in three are no link
    assert kept == Counter([(1, None), (2, ""), (3, " \n\t"), (4, "x"), (5, ODD[5][1]), (8, "lone words here now"), (None, None), (9, "one two three four five six"), (9, "one two three four five seven")])
    last = corpus_pipeline.STAGES[-1][1]
    assert last(spark, docs, DATA).count() == len(ODD) and last(spark, docs.limit(0), DATA).count() == 0


def test_pipeline_equals_its_plain_stages(spark):
    import corpus_pipeline

    from test_table_operators import brute_join
    from test_text_operators import brute_hits

    docs, labels = (spark.read.parquet(f"{DATA}/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.fit(docs, labels)
    given = {r["doc_id"]: (r["text"], r["source"]) for r in docs.collect()}
    left = {d: t for d, (t, _) in given.items() if plain_toxicity(t, model)[0] < 0.5}
    left = {d: left[d] for d in {c for _, _, c in brute_join(list(left.items()))}}
    items = [tuple(r) for r in spark.read.parquet(f"{DATA}/benchmark.parquet").collect()]
    left = {k[0]: left[k[0]] for k in brute_hits(list(left.items()), items) if not k[6]}
    out = {r["doc_id"]: r for r in corpus_pipeline.run(spark, DATA).collect()}
    assert set(out) == set(left)
    assert all(out[d]["text"] == left[d] or re.search(r"\[(EMAIL|IP|CARD|PHONE|IBAN|SSN|SECRET)\]", out[d]["text"]) for d in left)
    taken, _, target = plain_mix([(d, r["text"], given[d][1]) for d, r in out.items()])
    assert {d: r["taken"] for d, r in out.items()} == {d: taken[d] for d in out}
    assert all(r["size"] == len(WORD.findall(r["text"] or "")) and r["target"] == pytest.approx(target[given[d][1]]) for d, r in out.items())
