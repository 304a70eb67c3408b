"""Language identification in two levels: the family first, then one-versus-one linear support vector machines inside it.

A text is a bag of hashed character trigrams (over its UTF-8 bytes with A-Z in lower case, a window at each byte, padded
at the end), divided by their number. Each machine is a weight vector over the buckets; its margin on a text is the mean
weight of the text's trigrams, so scoring whole texts is one gather and one segmented sum for all machines together.
One-versus-one machines vote between families, then between the languages of the winning family.

Training takes whole texts of a sample of at most about `most_texts` labelled rows (or `LEAST_EACH` a label, where labels
are many), spread evenly over the labels by a hash of doc_id; the machines are fitted on the driver (squared hinge loss,
dual coordinate descent). Any number of languages is learnt. All else covers every row.

Defined cases: a null text or one without a letter is `und` with score 0; without any labelled row every text is `und`.
With one label every text with a letter gets it. Languages outside the family table form a family of their own each, up to
OWN_FAMILIES of them; more are put into as many families by the likeness of their trigrams. Of equal votes the larger sum of
margins wins, then the first name. Rows with null labels are not learnt from. Repeated rows give repeated results; other
columns are ignored, whatever their names (keep_identified passes them on); very long texts are read whole. An empty table
gives no rows.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import doc_text, lean, lower_ascii, mod_crc, spare_name, table, text_bytes, text_slices, unit_hash

BUCKETS = 4096
LEAST_EACH, OWN_FAMILIES = 20, 16
#: Families of some languages.
FAMILIES = {
    "germanic": ("en", "de", "nl", "sv", "da", "no", "nb", "nn", "is", "af", "fy", "lb", "yi"),
    "romance": ("fr", "es", "it", "pt", "ro", "ca", "gl", "oc", "la"),
    "slavic": ("ru", "uk", "be", "bg", "pl", "cs", "sk", "sr", "hr", "bs", "sl", "mk"),
    "turkic": ("tr", "az", "kk", "uz", "ky", "tk"),
    "uralic": ("fi", "et", "hu"),
    "indo-aryan": ("hi", "bn", "mr", "ne", "pa", "gu", "ur"),
    "sinitic": ("zh", "yue", "wuu"),
    "semitic": ("ar", "he", "am", "mt"),
}
FAMILY_OF = {lang: family for family, langs in FAMILIES.items() for lang in langs}


def trigram_buckets(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """A bucket for the window that begins at each byte; windows don't reach into the next text."""
    low = lower_ascii(data).astype(np.uint32)
    n = len(low)
    second, third = np.zeros(n, np.uint32), np.zeros(n, np.uint32)
    second[:-1], third[:-2] = low[1:], low[2:]
    lasts = offsets[1:][np.diff(offsets) > 0] - 1
    second[lasts] = 0
    third[lasts] = 0
    third[np.maximum(lasts - 1, 0)] = 0
    h = low * np.uint32(0x9E3779B1) + second * np.uint32(0x85EBCA77) + third * np.uint32(0xC2B2AE3D)
    return ((h ^ (h >> np.uint32(15))) * np.uint32(0x2C1B3C6D) >> np.uint32(20)).astype(np.int64)


def has_letter(texts: pa.Array, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    letters = np.zeros(len(data) + 1, np.int64)
    np.cumsum(((data | 32) >= 97) & ((data | 32) <= 122) & (data < 128), out=letters[1:])
    found = letters[offsets[1:]] > letters[offsets[:-1]]
    for i in np.flatnonzero(~found & (np.diff(offsets) > 0)).tolist():
        found[i] = any(map(str.isalpha, texts[i].as_py()))
    return found


class Machines:
    """Fitted weights, one column a pair, and what they vote on."""

    def __init__(self, languages: list[str], profiles: np.ndarray | None = None):
        self.languages = languages
        self.family = families_of(languages, profiles)
        self.families = sorted(set(self.family))
        members = {f: [i for i, x in enumerate(self.family) if x == f] for f in self.families}
        self.members = members
        self.pairs: list[tuple[str, object, object]] = [("family", a, b) for a, b in itertools.combinations(self.families, 2)]
        self.pairs += [("language", a, b) for f in self.families for a, b in itertools.combinations(members[f], 2)]
        self.weights = np.zeros((BUCKETS, max(1, len(self.pairs))), np.float32)
        self.scale = 1.0

    def fit(self, counts: np.ndarray, labels: np.ndarray) -> None:
        x = counts / np.maximum(1, counts.sum(axis=1, keepdims=True))
        self.scale = 1 / max(1e-9, float(np.sqrt((x**2).sum(axis=1)).mean()))
        x = (x * self.scale).astype(np.float32)
        family = np.array(self.family)[labels]
        for k, (level, a, b) in enumerate(self.pairs):
            first, second = ((family == a), (family == b)) if level == "family" else ((labels == a), (labels == b))
            rows = np.flatnonzero(first | second)
            self.weights[:, k] = fit_svm(x[rows], np.where(first[rows], 1.0, -1.0)) * self.scale

    def predict(self, margins: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Index of the language of each row of margins, and a score from 0 to 1."""
        n = len(margins)
        column = {(level, a, b): k for k, (level, a, b) in enumerate(self.pairs)}

        def vote(level: str, options: list) -> tuple[np.ndarray, np.ndarray]:
            votes = np.zeros((n, len(options)))
            least = np.full((n, len(options)), np.inf)
            total = np.zeros((n, len(options)))
            for (i, a), (j, b) in itertools.combinations(enumerate(options), 2):
                m = margins[:, column[level, a, b]].astype(np.float64)
                for at, sign in ((i, m), (j, -m)):
                    votes[:, at] += sign > 0
                    total[:, at] += sign
                    least[:, at] = np.minimum(least[:, at], sign)
            best = (votes + 1e-3 * np.tanh(total)).argmax(axis=1)
            sure = least[np.arange(n), best]
            return best, np.where(np.isinf(sure), 1.0, 1 / (1 + np.exp(-4 * np.clip(sure, -8, 8))))

        chosen, score = vote("family", self.families)
        language = np.zeros(n, np.int64)
        for f, name in enumerate(self.families):
            rows = np.flatnonzero(chosen == f)
            if len(rows):
                best, sure = vote("language", self.members[name])
                language[rows] = np.array(self.members[name])[best[rows]]
                score[rows] *= sure[rows]
        return language, score


def families_of(languages: list[str], profiles: np.ndarray | None = None) -> list[str]:
    """The family of each language; profiles: a row of mean trigram shares for each."""
    family = [FAMILY_OF.get(x, f"only {x}") for x in languages]
    other = [i for i, x in enumerate(languages) if x not in FAMILY_OF]
    if len(other) > OWN_FAMILIES and profiles is not None:
        # Cut in halves along the main direction of what is left, until there are OWN_FAMILIES groups.
        groups = [other]
        while len(groups) < OWN_FAMILIES:
            widest = max(groups, key=len)
            x = profiles[widest] - profiles[widest].mean(axis=0)
            along = np.linalg.svd(x, full_matrices=False)[0][:, 0]
            order = [widest[i] for i in np.argsort(along, kind="stable")]
            groups.remove(widest)
            groups += [order[: len(order) // 2], order[len(order) // 2 :]]
        for k, group in enumerate(groups):
            for i in group:
                family[i] = f"group {k:02d}"
    return family


def fit_svm(x: np.ndarray, y: np.ndarray, cost: float = 10.0, rounds: int = 30) -> np.ndarray:
    """Linear machine without intercept under squared hinge loss, by dual coordinate descent; classes weigh the same."""
    weights = np.zeros(x.shape[1], np.float32)
    alpha = np.zeros(len(y))
    own_cost = cost * np.where(y > 0, len(y) / max(1, 2 * (y > 0).sum()), len(y) / max(1, 2 * (y < 0).sum()))
    diagonal = (x.astype(np.float64) ** 2).sum(axis=1) + 1 / (2 * own_cost)
    order = np.random.default_rng(7)
    for _ in range(rounds):
        worst = 0.0
        for i in order.permutation(len(y)).tolist():
            gradient = y[i] * float(x[i] @ weights) - 1 + alpha[i] / (2 * own_cost[i])
            new = max(0.0, alpha[i] - gradient / diagonal[i])
            if new != alpha[i]:
                weights += np.float32((new - alpha[i]) * y[i]) * x[i]
                worst = max(worst, abs(new - alpha[i]))
                alpha[i] = new
        if worst < 1e-3:
            break
    return weights


def learn(labelled: DataFrame, most_texts: int = 1600) -> Machines:
    """labelled: doc_id, text, lang (not null)."""
    counts = {r["lang"]: r["n"] for r in labelled.groupBy("lang").agg(F.count("*").alias("n")).collect()}  # a row for each language
    if len(counts) < 2:
        return Machines(sorted(counts))
    each = max(LEAST_EACH, most_texts // len(counts))
    share = F.create_map(*[x for lang, n in sorted(counts.items()) for x in (F.lit(lang), F.lit(min(1.0, each / n)))])
    sample = labelled.where(unit_hash(F.col("doc_id"), F.lit("language")) < F.coalesce(share[F.col("lang")], F.lit(0.0)))

    def features(batches):
        for b in text_slices(batches):
            data, offsets = text_bytes(b.column("text"))
            keys = trigram_buckets(data, offsets) + np.repeat(np.arange(b.num_rows), np.diff(offsets)) * BUCKETS
            grid = np.bincount(keys, minlength=b.num_rows * BUCKETS).astype("<u4").reshape(b.num_rows, BUCKETS)
            yield pa.RecordBatch.from_arrays([b.column("lang"), b.column("doc_id"), pa.array([row.tobytes() for row in grid], pa.binary())], ["lang", "doc_id", "counts"])

    rows = sorted(sample.mapInArrow(lean(features), "lang string, doc_id long, counts binary").collect(), key=lambda r: (r["doc_id"] is None, r["doc_id"], r["counts"]))
    languages = sorted({r["lang"] for r in rows})
    place = {x: i for i, x in enumerate(languages)}
    x = np.array([np.frombuffer(r["counts"], "<u4") for r in rows], np.float32).reshape(len(rows), BUCKETS)
    labels = np.array([place[r["lang"]] for r in rows], np.int64)
    profiles = np.zeros((len(languages), BUCKETS))
    np.add.at(profiles, labels, x / np.maximum(1, x.sum(axis=1, keepdims=True)))
    machines = Machines(languages, profiles / np.maximum(1, np.bincount(labels, minlength=len(languages)))[:, None])
    if len(languages) > 1:
        machines.fit(x, labels)
    return machines


def judged_texts(texts: pa.Array, machines: Machines) -> tuple[np.ndarray, np.ndarray]:
    """Name of the predicted language of each text (`und` for none), and its score."""
    names = np.array([*machines.languages, "und"], object)
    data, offsets = text_bytes(texts)
    known = has_letter(texts, data, offsets) & bool(machines.languages)
    language, score = np.full(len(texts), len(names) - 1), np.zeros(len(texts))
    if known.any():
        buckets = trigram_buckets(data, offsets)
        full = np.flatnonzero(np.diff(offsets))
        margins = np.zeros((len(texts), machines.weights.shape[1]), np.float32)
        for k in range(machines.weights.shape[1]):
            margins[full, k] = np.add.reduceat(machines.weights[:, k][buckets], offsets[:-1][full], dtype=np.float64)
        margins /= np.maximum(1, np.diff(offsets))[:, None]
        best, sure = machines.predict(margins)
        language[known], score[known] = best[known], sure[known]
    return names[language], score


def predict_languages(docs: DataFrame, machines: Machines) -> DataFrame:
    """doc_id, lang_pred, score."""

    def run(batches):
        for b in text_slices(batches):
            language, score = judged_texts(b.column("text"), machines)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(language, pa.string()), pa.array(score)], ["doc_id", "lang_pred", "score"])

    return doc_text(docs).mapInArrow(lean(run), "doc_id long, lang_pred string, score double")


def labelled_rows(docs: DataFrame) -> DataFrame:
    """Rows with a language whose crc32 of doc_id leaves a remainder other than 2 by 4."""
    return doc_text(docs, "lang").where(F.col("lang").isNotNull() & (mod_crc(F.col("doc_id"), 4) != 2))


def identify(docs: DataFrame, **how) -> DataFrame:
    machines = learn(labelled_rows(docs), **how)
    return predict_languages(docs, machines).select("doc_id", (mod_crc(F.col("doc_id"), 4) == 2).alias("held_out"), "lang_pred", "score")


def keep_identified(docs: DataFrame, **how) -> DataFrame:
    """The rows of docs whose text is predicted to be in a language, with all their columns; those predicted `und` go.

    A null lang takes the prediction. Rows pass through the machines with all their columns, without a join.
    """
    machines = learn(labelled_rows(docs), **how)
    (told,) = spare_name(docs, "lang_pred")
    schema = T.StructType([*docs.schema.fields, T.StructField(told, T.StringType())])

    def run(batches):
        for b in text_slices(batches):
            language, _ = judged_texts(b.column(b.schema.get_field_index("text")), machines)
            yield b.append_column(told, pa.array(language, pa.string())).filter(pa.array(language != "und"))

    return docs.mapInArrow(lean(run), schema).select(*[F.coalesce("lang", told).alias(c) if c == "lang" else F.col(c) for c in docs.columns])


def op10_language_id(spark, sf_dir: str) -> DataFrame:
    return identify(table(spark, sf_dir, "documents"))
