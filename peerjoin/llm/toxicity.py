"""Toxicity scores: gradient-boosted trees over a few dense features of the whole text, with isotonic calibration.

Features: densities of three lexicons (a fixed English one; words and word stems learnt from labelled rows), hits close
to a second-person word, capitals, punctuation, obfuscated words (digits or symbols among letters, letters drawn out).

Learning uses a sample of at most about `most_rows` labelled rows, half of them toxic where there are enough, by a hash
of doc_id. It is split by crc32 of the doc_id into a part for the lexicon (entries by log odds of document counts,
LEXICON entries at most) and a part for trees; calibration uses margins of trees fitted without the row's half. Labels,
lang, source and doc_id are not features. Scoring covers every row.

Defined cases: a null text counts as empty; a text without a word has zero densities and is scored like any other. With
no labelled row, or one class alone, the score is the share of toxic labels (0 without labels). Null labels are not learnt from;
repeated labels of a document are averaged, from 0.5 up counting as toxic. An empty table gives no rows. Repeated rows give
repeated results; other columns are ignored, whatever their names; very long texts are read whole.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .boosting import Isotonic, Trees
from .common import doc_text, lean, mod_crc, table, text_slices, unit_hash, written

#: Common English insults, and second-person words of some languages.
INSULTS = frozenset(
    "idiot idiots stupid moron morons loser losers scum trash garbage pathetic worthless disgusting clown dumb fool fools jerk creep freak liar coward filth filthy vermin pig ugly imbecile retard bastard bitch asshole shit fuck fucking crap damn hate kill die".split()
)
SECOND_PERSON = frozenset("you your yours yourself u ur du dich dir dein deine euch ihr tu te toi ton ta tes vous votre vos tú ti usted ustedes vosotros vuestro".split())
TOKEN = re.compile(r"\w[\w@$!*]*")
LEXICON = 4000
STEMS = (4, 5, 6, 7)
NEAR = 4
FEATURES = ("log_words", "insult_rate", "insult_count", "word_rate", "word_count", "stem_rate", "stem_count", "weight_rate", "near_second", "second_rate", "capital_rate", "capital_words", "shout_rate", "punctuation_rate", "obfuscated_rate", "drawn_out_rate")
_CAPITAL = re.compile("[A-Z]+")
_ODD_INSIDE = re.compile(r"[^\W\d_]+[\d@$!*]+[^\W\d_]")
_DRAWN_OUT = re.compile(r"([^\W\d_])\1\1")


class Featurizer:
    """Features of texts, given the learnt entries: word or stem with '*' -> weight. Facts of words are kept once found."""

    #: Bytes of words that a worker keeps with their facts, about ENTRY a word besides its letters.
    KEPT_BYTES, ENTRY = 96 << 20, 200

    def __init__(self, entries: dict[str, float]):
        self.words = {w: v for w, v in entries.items() if not w.endswith("*")}
        self.stems = {w[:-1]: v for w, v in entries.items() if w.endswith("*")}
        self.codes: dict[str, int] = {}
        self.table = np.zeros((0, 8), np.float32)
        self.bytes = 0

    def _facts(self, token: str) -> tuple[float, ...]:
        w = token.lower()
        n, stem = len(w), 0.0
        for k in STEMS:
            if n > k:
                stem = max(stem, self.stems.get(w[:k], 0.0))
        own = self.words.get(w, 0.0)
        odd = not token.isalpha() and _ODD_INSIDE.search(token) is not None
        return (w in INSULTS, own > 0, stem > 0, max(own, stem), w in SECOND_PERSON, n > 1 and token.isupper(), odd, _DRAWN_OUT.search(w) is not None)

    def __call__(self, texts: list[str]) -> np.ndarray:
        out = np.zeros((len(texts), len(FEATURES)))
        if self.bytes > self.KEPT_BYTES:
            self.codes, self.table, self.bytes = {}, np.zeros((0, 8), np.float32), 0
        tokens = [TOKEN.findall(t) for t in texts]
        codes = self.codes
        new = list(set().union(*tokens) - codes.keys())
        if new:
            self.bytes += self.ENTRY * len(new) + sum(map(len, new))
            codes.update(zip(new, range(len(codes), len(codes) + len(new))))
            self.table = np.concatenate([self.table, np.array([self._facts(t) for t in new], np.float32)])
        sizes = np.fromiter(map(len, tokens), np.int64, len(tokens))
        flat = np.fromiter(map(codes.__getitem__, chain.from_iterable(tokens)), np.int64, int(sizes.sum()))
        out[:, 0] = np.log1p(sizes)
        full = np.flatnonzero(sizes)
        if len(full):
            facts = self.table[flat]
            begins = (np.cumsum(sizes) - sizes)[full]
            sums = np.add.reduceat(facts, begins, axis=0, dtype=np.float64)
            for i, a, s in zip(full.tolist(), begins.tolist(), sums):
                out[i, 1:] = self._row(texts[i], facts[a : a + sizes[i]], s)
        return out

    @staticmethod
    def _row(text: str, facts: np.ndarray, sums: np.ndarray) -> list[float]:
        n = len(facts)
        insult, word, stem, weight, second, capital, odd, drawn = sums.tolist()
        near = 0
        if second and insult + word + stem:
            hits = np.flatnonzero(facts[:, :3].any(axis=1))
            you = np.flatnonzero(facts[:, 4])
            at = np.searchsorted(you, hits)
            before, after = hits - you[np.maximum(at - 1, 0)], you[np.minimum(at, len(you) - 1)] - hits
            near = int(((np.abs(before) <= NEAR) | (np.abs(after) <= NEAR)).sum())
        length = max(1, len(text))
        marks = text.count("!") + text.count("?")
        points = marks + text.count(".") + text.count(",") + text.count(";") + text.count(":")
        capitals = length - len(_CAPITAL.sub("", text)) if text else 0
        return [insult / n, insult, word / n, word, stem / n, stem, weight / n, near, second / n, capitals / length, capital / n, marks / length, points / length, odd / n, drawn / n]


def sample_labelled(docs: DataFrame, labels: DataFrame, most_rows: int) -> DataFrame:
    """doc_id, text, toxic (0 or 1): a bounded sample of rows with a label, as many toxic as not where possible."""
    known = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & (mod_crc(F.col("doc_id"), 5) != 0))
    known = known.groupBy("doc_id").agg((F.avg("toxic") >= 0.5).cast("int").alias("toxic"))
    counts = {r["toxic"]: r["n"] for r in known.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    toxic = min(counts.get(1, 0), most_rows // 2)
    shares = {1: toxic / max(1, counts.get(1, 0)), 0: min(1.0, (most_rows - toxic) / max(1, counts.get(0, 0)))}
    share = F.when(F.col("toxic") == 1, shares[1]).otherwise(shares[0])
    chosen = known.where(unit_hash(F.col("doc_id"), F.lit("toxicity")) < share)
    # At most about most_rows rows, whatever the input.
    return doc_text(docs).join(F.broadcast(chosen), "doc_id")


def learn_lexicon(sample: DataFrame) -> dict[str, float]:
    """Words, and stems marked with '*', that are far likelier in toxic texts; by log odds of document counts."""

    def count(batches):
        seen: dict[int, Counter] = {0: Counter(), 1: Counter()}
        n = Counter()
        for b in batches:
            for text, toxic in zip(b.column("text").to_pylist(), b.column("toxic").to_pylist()):
                words = set(re.findall(r"[^\W\d_]+", text.lower()))
                stems = {f"{w[:k]}*" for w in words for k in STEMS if len(w) > k}
                seen[toxic].update(words)
                seen[toxic].update(stems)
                n[toxic] += 1
        entries = list(set(seen[0]) | set(seen[1]))
        entries.append("")
        seen[0][""], seen[1][""] = n[0], n[1]
        yield pa.RecordBatch.from_arrays([pa.array(entries, pa.string()), pa.array([seen[1][e] for e in entries], pa.int64()), pa.array([seen[0][e] for e in entries], pa.int64())], ["entry", "toxic", "clean"])

    counts = sample.mapInArrow(lean(count), "entry string, toxic long, clean long").groupBy("entry").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))
    counts = counts.where("entry = '' or toxic >= 3")
    top = counts.orderBy((F.col("entry") != ""), F.desc(F.col("toxic") / (F.col("clean") * 10 + 1)), "entry").limit(3 * LEXICON).collect()
    if not top or top[0]["entry"] != "":
        return {}
    n_toxic, n_clean = max(1, top[0]["toxic"]), max(1, top[0]["clean"])
    weights = {r["entry"]: math.log((r["toxic"] + 0.5) / (n_toxic + 1)) - math.log((r["clean"] + 0.5) / (n_clean + 1)) for r in top[1:]}
    # Rare entries need to be purer; a tenth of a per cent of the toxic texts at least must have one.
    least = max(3, n_toxic // 1000)
    good = {r["entry"]: weights[r["entry"]] for r in top[1:] if r["toxic"] >= least and weights[r["entry"]] >= 2.0}
    return dict(sorted(good.items(), key=lambda x: (-x[1], x[0]))[:LEXICON])


class Model:
    def __init__(self, entries: dict[str, float], trees: Trees, calibrate: Isotonic | None, share: float):
        self.entries, self.trees, self.calibrate, self.share = entries, trees, calibrate, share

    def scores(self, features: np.ndarray) -> np.ndarray:
        if self.calibrate is None:
            return np.full(len(features), self.share)
        return np.clip(self.calibrate(self.trees.margin(features)), 0, 1)


def learn(docs: DataFrame, labels: DataFrame, most_rows: int = 12000) -> Model:
    sample = sample_labelled(docs, labels, most_rows).withColumn("part", mod_crc(F.col("doc_id"), 5).cast("int"))
    sample = written(sample, "toxicity")
    entries = learn_lexicon(sample.where("part in (1, 2)"))

    def features(batches):
        f = Featurizer(entries)
        for b in text_slices(batches):
            x = f(b.column("text").to_pylist())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("part"), b.column("toxic"), pa.array(x.tolist(), pa.list_(pa.float64()))], ["doc_id", "part", "toxic", "x"])

    rows = sorted(sample.where("part in (3, 4)").mapInArrow(lean(features), "doc_id long, part int, toxic int, x array<double>").collect(), key=lambda r: r["doc_id"])
    x = np.array([r["x"] for r in rows]).reshape(len(rows), len(FEATURES))
    y = np.array([r["toxic"] for r in rows], float)
    part = np.array([r["part"] for r in rows])
    share = float(y.mean()) if len(y) else 0.0
    if len(np.unique(y)) < 2:
        return Model(entries, Trees(), None, share)
    margin = np.zeros(len(y))
    for held in (3, 4):
        other = Trees().fit(x[part != held], y[part != held])
        margin[part == held] = other.margin(x[part == held])
    return Model(entries, Trees().fit(x, y), Isotonic().fit(margin, y), share)


_featurizers: dict[int, Featurizer] = {}


def featurizer(entries: dict[str, float]) -> Featurizer:
    key = hash(frozenset(entries.items()))
    if key not in _featurizers:
        _featurizers.clear()
        _featurizers[key] = Featurizer(entries)
    return _featurizers[key]


def score_toxicity(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, score, predicted."""

    def run(batches):
        f = featurizer(model.entries)
        for b in text_slices(batches):
            s = model.scores(f(b.column("text").to_pylist()))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], ["doc_id", "score", "predicted"])

    return doc_text(docs).mapInArrow(lean(run), "doc_id long, score double, predicted int")


def op5_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = score_toxicity(docs, learn(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", (mod_crc(F.col("doc_id"), 5) == 0).alias("held_out"), "score", "predicted")
