"""Quality rules as a short-circuit cascade.

Rules are conjunctive: a text is kept when none rejects it, so the verdict does not depend on the order, but the cost
does. `plan` times every rule on a sample and counts what it rejects; rules then run by rejection per second, highest
first, and each only on the texts that no earlier rule has rejected. The sample is drawn row by row (a Bernoulli draw of
SAMPLE rows on average, whole texts) and measured where it lies: each task sends one row a rule, however large the corpus.

Defined cases: a null text counts as an empty one (no words, so the length rule rejects it); ties in the order are
broken by rule name; repeated rows are judged each; an empty sample keeps the rules as given; an empty table gives no
rows; columns of docs that have the names of new ones are replaced.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .storage import plus, without
from .textbytes import LEAD, NONSPACE, Texts, chunks, mix, runs

#: Rows of the sample on which `plan` times the rules, on average; share of the texts left that a rule must reject
#: before the rest is cut out anew (cutting costs a copy and the facts found so far).
SAMPLE, WORTH = 400, 0.25

_SYMBOL = np.isin(np.arange(256), np.frombuffer(b"#*$%&|<>", np.uint8))


def repeated(group: np.ndarray, h1: np.ndarray, h2: np.ndarray) -> np.ndarray:
    """Which entries have an equal in the same group (by two hashes), and which of them have an earlier one: codes 0, 1, 2."""
    key = mix(h1 + group.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    order = np.argsort(key, kind="stable")
    k, g, h = key[order], group[order], h2[order]
    same = (k[1:] == k[:-1]) & (g[1:] == g[:-1]) & (h[1:] == h[:-1])
    code = np.zeros(len(key), np.int8)
    code[order[:-1][same]] = 1
    code[order[1:][same]] = 2
    return code


class Facts:
    """Counts of some texts, each computed when first asked for."""

    def __init__(self, texts: Texts):
        self.texts = texts
        self._have: dict[str, np.ndarray] = {}

    def __getattr__(self, name: str) -> np.ndarray:
        if name.startswith("_"):
            raise AttributeError(name)
        if name not in self._have:
            self._have[name] = getattr(self, f"_{name}")()
        return self._have[name]

    def _words(self):
        return self.texts.words(NONSPACE)

    def _n_words(self):
        return self.words.counts.astype(np.int64)

    def _word_chars(self):
        t = self.texts
        return t.total((LEAD & NONSPACE)[t.bytes], t.off[:-1], t.off[1:])

    def _n_symbols(self):
        t = self.texts
        return t.total(_SYMBOL[t.bytes], t.off[:-1], t.off[1:])

    def _full_lines(self):
        """Start, end and text of every line that holds a word."""
        t = self.texts
        starts, ends, first = t.lines()
        owner = np.repeat(np.arange(t.n), np.diff(first))
        full = t.total(NONSPACE[t.bytes], starts, ends) > 0
        return starts[full], ends[full], owner[full]

    def _n_lines(self):
        return np.bincount(self.full_lines[2], minlength=self.texts.n).astype(np.int64)

    def _n_dup_lines(self):
        t = self.texts
        starts, ends, owner = self.full_lines
        code = repeated(owner, t.hashes(starts, ends, 0, True), t.hashes(starts, ends, 1, True))
        return np.bincount(owner[code == 2], minlength=t.n).astype(np.int64)

    def _n_repeat_words(self):
        w, t = self.words, self.texts
        owner = w.owner()
        if len(owner) < 3:
            return np.zeros(t.n, np.int64)
        h1, h2 = runs(w.hashes(0, True), 3), runs(w.hashes(1, True), 3)
        whole = np.flatnonzero(np.concatenate([owner[2:] == owner[:-2], [False, False]]))
        twice = whole[repeated(owner[whole], h1[whole], h2[whole]) > 0]
        inside = np.zeros(len(owner), bool)
        for j in range(3):
            inside[twice + j] = True
        return np.bincount(owner[inside], minlength=t.n).astype(np.int64)


@dataclass(frozen=True)
class Rule:
    """Rejects the texts for which `test` of their facts is true."""

    name: str
    test: Callable[[Facts], np.ndarray]


#: The first two are the base rules; all thresholds are integers so that SQL computes the same verdicts.
RULES = (
    Rule("few_words", lambda f: f.n_words < 50),
    Rule("repeated_windows", lambda f: 100 * f.n_repeat_words > 50 * f.n_words),
    Rule("many_symbols", lambda f: 100 * f.n_symbols > 10 * f.word_chars),
    Rule("repeated_lines", lambda f: 100 * f.n_dup_lines > 30 * f.n_lines),
    Rule("odd_word_length", lambda f: (f.word_chars > 20 * f.n_words) | (f.word_chars < 2 * f.n_words)),
)


def judge(texts: Texts, column: pa.Array, rules: tuple[Rule, ...], known: Facts | None = None) -> np.ndarray:
    """Number of the first rule that rejects each text, -1 where all pass; later rules see only the rest.

    With facts that are wanted of all texts in any case, the rules read those, and nothing is cut out.
    """
    out = np.full(texts.n, -1, np.int32)
    left, open_ = np.arange(texts.n), np.ones(texts.n, bool)
    facts = known or Facts(texts)
    for k, rule in enumerate(rules):
        if not open_.any():
            break
        bad = np.broadcast_to(rule.test(facts), len(left)) & open_
        out[left[bad]] = k
        open_ &= ~bad
        if known is None and open_.mean() <= 1 - WORTH and open_.any():
            left, open_ = left[open_], np.ones(int(open_.sum()), bool)
            facts = Facts(Texts(column.take(pa.array(left))))
    return out


def plan(docs: DataFrame, rules: tuple[Rule, ...] = RULES, sample: int = SAMPLE) -> list[dict]:
    """Seconds a text and share rejected of every rule on about `sample` texts, in the order to run."""
    total = docs.count()
    take = docs.select(F.col("text").cast("string").alias("text"))
    if total > sample:
        take = take.sample(False, sample / total, 7)

    def measure(batches):
        took, bad, n = np.zeros(len(rules)), np.zeros(len(rules), np.int64), 0
        for batch in batches:
            for _, texts in chunks(batch, "text"):
                n += texts.n
                for k, rule in enumerate(rules):
                    t = time.perf_counter()
                    bad[k] += int(np.broadcast_to(rule.test(Facts(texts)), texts.n).sum())
                    took[k] += time.perf_counter() - t
        if n:
            yield pa.RecordBatch.from_arrays([pa.array([r.name for r in rules]), pa.array(took), pa.array(bad), pa.array([n] * len(rules), pa.int64())], names=["rule", "s", "bad", "n"])

    got = take.mapInArrow(measure, "rule string, s double, bad long, n long").groupBy("rule").agg(F.sum("s").alias("s"), F.sum("bad").alias("bad"), F.sum("n").alias("n")).collect()
    seen = {r["rule"]: r for r in got}
    if not seen:
        return [{"rule": r.name, "seconds": None, "rejects": None} for r in rules]
    rows = [{"rule": r.name, "seconds": seen[r.name]["s"] / seen[r.name]["n"], "rejects": seen[r.name]["bad"] / seen[r.name]["n"]} for r in rules]
    return sorted(rows, key=lambda r: (-r["rejects"] / max(r["seconds"], 1e-9), r["rule"]))


#: Counts that `cascade` can return beside its verdict.
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def cascade(docs: DataFrame, rules: tuple[Rule, ...] = RULES, order: list[str] | None = None, counted: bool = False) -> DataFrame:
    """docs with rejected_by (the first rejecting rule in the order run, null where kept) and kept; with counted, also COUNTS of
    the whole text. Equal names are replaced."""
    names = order or [p["rule"] for p in plan(docs, rules)]
    by = {r.name: r for r in rules}
    ordered = tuple(by[n] for n in names)
    more = COUNTS if counted else ()
    base = without(docs, "rejected_by", "kept", *more)
    schema = plus(base, rejected_by=T.StringType(), kept=T.BooleanType(), **{n: T.LongType() for n in more})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        labels = np.array([r.name for r in ordered] + [None], object)
        for batch in batches:
            for rows, texts in chunks(batch, "text"):
                column = rows.column(rows.schema.get_field_index("text"))
                facts = Facts(texts) if counted else None
                first = judge(texts, column, ordered, facts)
                yield pa.RecordBatch.from_arrays([*rows.columns, pa.array(labels[first], pa.string()), pa.array(first < 0), *[pa.array(getattr(facts, n), pa.int64()) for n in more]], names=[*rows.schema.names, "rejected_by", "kept", *more])

    return base.mapInArrow(run, schema)
