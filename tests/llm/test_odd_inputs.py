"""Colliding strings, clashing column names, repeated rows, very long texts, and what lies beyond former limits."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from peerjoin.llm import exact_dedup, language_id, mixing, ngram_join, quality, secrets
from peerjoin.llm.common import span_hashes
from peerjoin.llm.components import components

CLASHING = ("kept_id", "own_id", "own_sha", "own_len", "_kept", "_kept_id", "_nth", "_sha", "_s", "_l", "_topic", "_tokens", "_odds", "_row", "lang_pred", "kept", "topic", "tokens", "odds", "score", "n", "rep", "fam", "g_id", "spans", "found", "_id", "_found")


def wide(spark, rows):
    """documents with rows of (doc_id, text, lang, source) and columns of many names more."""
    docs = spark.createDataFrame([(i, t, la, s, len(t or "")) for i, t, la, s in rows], "doc_id long, text string, lang string, source string, n_chars long")
    return docs.withColumns({c: F.concat(F.lit(f"{c} of "), F.coalesce(F.col("doc_id").cast("string"), F.lit("none"))) for c in CLASHING})


def doubled(n=1024):
    """Two strings that collide under every polynomial modulo a power of two."""
    s, t = "a", "b"
    while len(s) < n:
        s, t = s + t, t + s
    return s, t


def test_hashes_of_doubled_strings_differ():
    for n in (2, 8, 16, 64, 128, 1024, 4096):
        s, t = doubled(n)
        data = np.frombuffer((s + t).encode(), np.uint8)
        a, b = span_hashes(data, np.array([0, len(s)]), np.array([len(s), 2 * len(s)]))
        assert a != b
    data = np.zeros(300, np.uint8)
    assert len(set(span_hashes(data, np.zeros(300, np.int64), np.arange(1, 301)).tolist())) == 300


def test_doubled_strings_in_the_operators(spark):
    s, t = doubled()
    docs = spark.createDataFrame([(1, s), (2, t)], "doc_id long, text string")
    assert {r["doc_id"]: r["component_id"] for r in ngram_join.near_duplicates(docs).collect()} == {1: 1, 2: 2}
    lines = spark.createDataFrame([(1, f"{s}\n{t}\n{s}")], "doc_id long, text string")
    assert quality.judge_quality(lines).first()["n_dup_lines"] == 1


STAGES = {"language": language_id.keep_identified, "exact": exact_dedup.drop_exact_copies, "near": ngram_join.keep_one_each, "mix": mixing.keep_mix, "redact": secrets.redact}


@pytest.mark.parametrize("stage", STAGES)
def test_stages_keep_any_columns(spark, stage):
    long_ = " ".join(f"long{i % 700}" for i in range(60_000))
    rows = [(i, f"the text number {i} has words of its own like w{i} x{i} y{i} z{i}", "en" if i % 2 else "de", "a") for i in range(40)]
    rows += [(100, long_, "en", "b"), (101, None, None, None), (102, "", "en", "b"), (103, "same words here", "en", "b"), (103, "same words here", "en", "b"), (None, "no id here at all", None, "c")]
    docs = wide(spark, rows)
    out = STAGES[stage](docs)
    assert out.columns == docs.columns and out.schema == docs.schema
    got = out.collect()
    assert 20 < len(got) <= len(rows)
    for r in got:
        assert all(r[c] == f"{c} of {'none' if r['doc_id'] is None else r['doc_id']}" for c in CLASHING)
    if stage == "exact":
        assert sum(r["doc_id"] == 103 for r in got) == 1
    assert STAGES[stage](docs.limit(0)).count() == 0


def test_components_beyond_a_task(spark):
    """Nodes over what a task keeps: star rounds settle them."""
    links = [(i, i + 1) for i in range(0, 400) if i % 40] + [(1000 + i, 2000 + i % 7) for i in range(50)]
    up = {}

    def root(i):
        while up.setdefault(i, i) != i:
            i = up[i]
        return i

    for a, b in links:
        x, y = root(a), root(b)
        up[max(x, y)] = min(x, y)
    got = {r["node"]: r["label"] for r in components(spark.createDataFrame(links, "a long, b long").repartition(4), most=10).collect()}
    assert got == {i: root(i) for i in up}


def test_large_families_in_parts(spark, monkeypatch):
    """A family of several blocks whose parts don't link, though all share their rare prefix."""
    monkeypatch.setattr(ngram_join, "BLOCK", 4)
    monkeypatch.setattr(ngram_join, "LONG_RUN", 3)
    r = np.random.default_rng(5)
    shared = [f"s{i}" for i in range(30)]
    texts = []
    for part in range(6):
        base = [f"p{part}w{i}" for i in range(20)]
        for k in range(int(r.integers(2, 14))):
            texts.append(" ".join(shared + base + [f"e{part}x{k}"]))
    sets = [{tuple(w[k : k + 5]) for k in range(len(w) - 4)} for w in (t.split() for t in texts)]
    up = list(range(len(texts)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i, a in enumerate(sets):
        for j in range(i):
            if 100 * len(a & sets[j]) >= 80 * len(a | sets[j]):
                x, y = root(i), root(j)
                up[max(x, y)] = min(x, y)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {x["doc_id"]: x["component_id"] for x in ngram_join.near_duplicates(docs).collect()}
    assert [got[i] for i in range(len(texts))] == [root(i) for i in range(len(texts))]
    assert len(set(got.values())) > 1


def test_more_languages_than_a_hundred(spark):
    r = np.random.default_rng(3)
    names = [f"l{i:03d}" for i in range(120)]
    vocabulary = {x: ["".join(chr(97 + c) for c in r.integers(0, 26, 4)) for _ in range(12)] for x in names}
    rows = [(i, " ".join(r.choice(vocabulary[x], 30)), x) for i, x in enumerate(names * 16)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    machines = language_id.learn(language_id.labelled_rows(docs))
    assert len(machines.languages) == 120 and len(machines.pairs) < 120 * 119 / 2
    got = {x["doc_id"]: x["lang_pred"] for x in language_id.predict_languages(docs, machines).collect()}
    assert np.mean([got[i] == x for i, _, x in rows]) > 0.95
