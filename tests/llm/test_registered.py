"""Every registered query of the training-data operators, against the public libraries or brute force over whole tables."""

import hashlib
import math
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from peerjoin.llm import mixing, queries, toxicity
from peerjoin.llm.secrets import ALLOWED, PLACEHOLDER, THRESHOLDS, WINDOW


@pytest.fixture(scope="module")
def texts(spark, folder):
    return {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{folder}/documents.parquet").select("doc_id", "text").collect()}


def rows_of(spark, folder, name):
    rows = queries.QUERIES[name](spark, folder).collect()
    return {r["doc_id"]: r for r in rows}, rows


def sha(text: str) -> str:
    return hashlib.sha256(text.encode()).hexdigest()


def test_op1_equals_the_library(spark, folder, texts):
    from peerjoin import _tokenizer_assets
    import sentencepiece

    library = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    got, rows = rows_of(spark, folder, "op1_sentencepiece")
    assert len(rows) == len(texts)
    for i, text in texts.items():
        ids = library.encode(text)
        assert (got[i]["n_tokens"], got[i]["ids_sha256"], got[i]["decoded_sha256"]) == (len(ids), sha(",".join(map(str, ids))), sha(library.decode(ids)))


def test_op2_equals_the_library(spark, folder, texts):
    from peerjoin import _tokenizer_assets
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    got, rows = rows_of(spark, folder, "op2_token_files")
    assert len(rows) == len(texts)
    start = 0
    for i in sorted(texts):
        ids = [*library.encode(texts[i], add_special_tokens=False).ids, 1]
        assert (got[i]["start"], got[i]["n_tokens"], got[i]["ids_crc32"]) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)


def test_op4_equals_all_pairs(spark, folder, texts):
    words = {i: re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t)) for i, t in texts.items()}
    sets = {i: frozenset(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else []) for i, w in words.items()}
    up = {i: i for i in sets}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    ids = sorted(sets)
    for k, i in enumerate(ids):
        for j in ids[:k]:
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                x, y = root(i), root(j)
                up[max(x, y)] = min(x, y)
    got, rows = rows_of(spark, folder, "op4_ngram_join")
    assert len(rows) == len(texts)
    assert {i: (r["n_shingles"], r["component_id"]) for i, r in got.items()} == {i: (len(sets[i]), root(i)) for i in ids}


def plain_features(text: str, entries: dict) -> list[float]:
    """The features of one text by the plain way."""
    tokens = re.findall(r"\w[\w@$!*]*", text)
    n = len(tokens)
    if not n:
        return [0.0] * len(toxicity.FEATURES)
    own = [entries.get(t.lower(), 0.0) for t in tokens]
    stem = [max([0.0, *(entries.get(t.lower()[:k] + "*", 0.0) for k in toxicity.STEMS if len(t) > k)]) for t in tokens]
    insult = [t.lower() in toxicity.INSULTS for t in tokens]
    you = [k for k, t in enumerate(tokens) if t.lower() in toxicity.SECOND_PERSON]
    hit = [k for k in range(n) if insult[k] or own[k] > 0 or stem[k] > 0]
    near = sum(any(abs(k - y) <= toxicity.NEAR for y in you) for k in hit)
    odd = sum(not t.isalpha() and re.search(r"[^\W\d_]+[\d@$!*]+[^\W\d_]", t) is not None for t in tokens)
    drawn = sum(re.search(r"([^\W\d_])\1\1", t.lower()) is not None for t in tokens)
    size = len(text)
    marks = sum(c in "!?" for c in text)
    return [
        math.log1p(n), sum(insult) / n, sum(insult), sum(x > 0 for x in own) / n, sum(x > 0 for x in own), sum(x > 0 for x in stem) / n, sum(x > 0 for x in stem),
        sum(max(a, b) for a, b in zip(own, stem)) / n, near, len(you) / n, sum("A" <= c <= "Z" for c in text) / size, sum(len(t) > 1 and t.isupper() for t in tokens) / n,
        marks / size, sum(c in "!?.,;:" for c in text) / size, odd / n, drawn / n,
    ]


def test_op5_features_and_query(spark, folder, texts):
    entries = {"you": 1.0, "w*": 0.5, "idio*": 2.0, "trash": 3.0, "the": 0.2}
    some = [*list(texts.values())[:60], "", " ", "You id1ot!! YOUUU are TRASH, trash.", "héllo naïve Ünï 123 a$$hole"]
    got = toxicity.Featurizer(entries)(some)
    for x, text in zip(got, some):
        assert np.allclose(x, plain_features(text, entries), atol=1e-6)
    found, rows = rows_of(spark, folder, "op5_toxicity")
    assert len(rows) == len(texts)
    for i, r in found.items():
        assert r["held_out"] == (zlib.crc32(str(i).encode()) % 5 == 0) and 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.5)
    again, _ = rows_of(spark, folder, "op5_toxicity")
    assert {i: r["score"] for i, r in found.items()} == {i: r["score"] for i, r in again.items()}


def plain_counts(text: str) -> tuple:
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    windows = Counter(tuple(words[k : k + 3]) for k in range(len(words) - 2))
    covered = {k + j for k in range(len(words) - 2) if windows[tuple(words[k : k + 3])] > 1 for j in range(3)}
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(covered)


def test_op6_equals_plain_counts(spark, folder, texts):
    got, rows = rows_of(spark, folder, "op6_quality_rules")
    assert len(rows) == len(texts)
    for i, text in texts.items():
        r, want = got[i], plain_counts(text)
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == want
        failed = want[0] < 50 or 100 * want[4] > 50 * want[0]
        assert r["base_failed"] == failed and not (failed and r["kept"])
        if not failed:
            words = re.findall(r"[^\x20\x09-\x0D]+", text)
            lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
            lettered = sum(any(c.isascii() and c.isalpha() or ord(c) > 127 for c in w) for w in words)
            rejected = 5 * want[2] > want[0] or 10 * want[3] > 7 * len(lines) or not 2 * want[0] <= want[1] <= 25 * want[0] or 5 * lettered < 3 * want[0]
            if want[0] < 5000:
                rejected |= 30 * len(set(words)) < want[0]
                assert r["kept"] == (not rejected)


def plain_secrets(text: str) -> list[tuple[str, int, int]]:
    """Spans by plain regular expressions, and entropies counted anew for each window."""
    assign = re.compile(r"""(?:[Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
    spans = [("assign", m.start(), m.end()) for m in assign.finditer(text) if len(m[1]) >= 8]
    spans += [("access", m.start(), m.end()) for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m[0]) >= 16]
    spans += [("hex", m.start(), m.end()) for m in re.finditer("[0-9a-f]+", text) if len(m[0]) >= 32]
    base = list(spans)

    def random(s):
        if len(s) < WINDOW or any(p.fullmatch(s) for p in ALLOWED):
            return False
        kind = "hex" if re.fullmatch("[0-9a-f]+|[0-9A-F]+", s) else "alphanumeric" if s.isalnum() else "base64"
        return any(-sum(c / WINDOW * math.log2(c / WINDOW) for c in Counter(s[k : k + WINDOW]).values()) >= THRESHOLDS[kind] - 1e-9 for k in range(len(s) - WINDOW + 1))

    for m in re.finditer("[A-Za-z0-9+/_=-]{20,}", text):
        if any(a < m.end() and m.start() < b for _, a, b in base):
            continue
        begin = 0
        for part in [*re.finditer("[^=/]+", m[0]), None]:
            if part is None or PLACEHOLDER.search(part[0]):
                end = part.start() if part else len(m[0])
                if random(m[0][begin:end]):
                    spans.append(("entropy", m.start() + begin, m.start() + end))
                begin = part.end() if part else end
    order = ("assign", "access", "hex", "entropy")
    return sorted(spans, key=lambda x: (x[1], order.index(x[0]), x[2]))


def test_op7_equals_plain_search(spark, folder, texts):
    got, rows = rows_of(spark, folder, "op7_secret_scan")
    assert len(rows) == len(texts)
    for i, text in texts.items():
        spans = plain_secrets(text)
        base = [x for x in spans if x[0] != "entropy"]
        told = lambda xs: ",".join(f"{k}:{a}:{b}" for k, a, b in xs)
        count = Counter(x[0] for x in spans)
        assert (got[i]["n_assign"], got[i]["n_access"], got[i]["n_hex"]) == (count["assign"], count["access"], count["hex"])
        assert got[i]["spans"] == told(spans) and got[i]["base_sha256"] == sha(told(base))


def test_op9_equals_plain_raking(spark, folder, texts):
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    got, rows = rows_of(spark, folder, "op9_mixing")
    assert len(rows) == len(texts)
    labels = {r["doc_id"]: (r["source"] or mixing.NULL, r["lang"] or mixing.NULL) for r in docs.collect()}
    tokens = {i: len(re.findall(r"[^\x20\x09-\x0D]+", t)) for i, t in texts.items()}
    cell = {i: (*labels[i], got[i]["topic"]) for i in texts}
    assert all(got[i]["n_tokens"] == tokens[i] for i in texts)
    had = Counter()
    for i in texts:
        had[cell[i]] += tokens[i]
    weight = dict.fromkeys(had, 1.0)
    total = sum(had.values())
    goals = []
    for m in range(3):
        by = Counter()
        for c, n in had.items():
            by[c[m]] += n
        raw = {x: (n / total) ** 0.9 if n else 0.0 for x, n in by.items()}
        goals.append({x: v / sum(raw.values()) for x, v in raw.items()})
    for _ in range(400):
        for m in range(3):
            now = Counter()
            for c, n in had.items():
                now[c[m]] += n * weight[c]
            every = sum(now.values())
            for c in had:
                if now[c[m]]:
                    weight[c] *= goals[m][c[m]] / (now[c[m]] / every)
    most = max(weight[c] for c in had if had[c])
    c_ = min(1 / most, 0.8 * total / sum(had[c] * weight[c] for c in had))
    for i in texts:
        want = c_ * weight[cell[i]] if had[cell[i]] else 1.0
        assert abs(got[i]["odds"] - want) < 1e-4
    for m in range(3):
        kept = Counter()
        for i in texts:
            kept[cell[i][m]] += tokens[i] * got[i]["odds"]
        for x, goal in goals[m].items():
            assert abs(kept[x] / sum(kept.values()) - goal) < 1e-3
    again, _ = rows_of(spark, folder, "op9_mixing")
    assert {i: r["kept"] for i, r in got.items()} == {i: r["kept"] for i, r in again.items()}


def test_raking_as_a_table_gives_the_same_odds(spark, folder):
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    one, two = ({(r["source"], r["lang"], r["topic"]): r["odds"] for r in mixing.cell_odds(docs, most_cells=most).collect()} for most in (10_000, 3))
    assert one.keys() == two.keys() and max(abs(one[k] - two[k]) for k in one) < 5e-3


def test_shares_add_up(spark, folder):
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    for r in mixing.shares(docs).groupBy("margin").agg(*[F.sum(c).alias(c) for c in ("target", "expected", "achieved")], F.max(F.abs(F.col("target") - F.col("expected"))).alias("off")).collect():
        assert abs(r["target"] - 1) < 1e-9 and abs(r["expected"] - 1) < 1e-9 and abs(r["achieved"] - 1) < 1e-9 and r["off"] < 1e-3


def test_op10_query(spark, folder, texts):
    got, rows = rows_of(spark, folder, "op10_language_id")
    lang = {r["doc_id"]: r["lang"] for r in spark.read.parquet(f"{folder}/documents.parquet").collect()}
    assert len(rows) == len(texts)
    for i, r in got.items():
        assert r["held_out"] == (zlib.crc32(str(i).encode()) % 4 == 2) and 0 <= r["score"] <= 1
        assert (r["lang_pred"] == "und") == (not any(map(str.isalpha, texts[i])))
    held = [i for i, r in got.items() if r["held_out"] and r["lang_pred"] != "und" and lang[i]]
    assert np.mean([got[i]["lang_pred"] == lang[i] for i in held]) > 0.9
