"""Language identification in two steps: the family first, then the language within its family.

Texts become counts of hashed byte trigrams of their lower-cased letters (Latin-1 capitals included),
over the whole text, square-rooted and normalised. Each step is a set of one-versus-one linear support
vector machines (squared hinge, trained by accelerated gradient descent): between families, and between
the languages of one family. Languages without a known family are families of their own.

Training takes a bounded sample: about ``per_language`` labelled documents of each of the ``LANGUAGES`` most
frequent languages, chosen by a hash of the id. They are turned into feature vectors on the executors, so what the driver gathers is
bounded by per_language x languages x FEATURES x 2 bytes whatever the table holds.

Defined results: a text that is null or has no letter is ``und`` with score 0; rows whose id or language
is null are not learned from, and a row whose id is null is not held out; without any labelled row all
is ``und``; repeated rows get equal answers; an empty table gives none; columns of the input pass through.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from quartets.llm.common import fresh, utf8

FEATURES = 4096
PER_LANGUAGE = 500
#: Languages that are learned at most: the most frequent ones, so that junk codes make no machines without end.
LANGUAGES = 200
#: Families of languages with established codes.
FAMILIES = {
    "germanic": ["en", "de", "nl", "sv", "da", "no", "nb", "nn", "is", "af", "lb", "fy", "yi"],
    "romance": ["fr", "es", "it", "pt", "ro", "ca", "gl", "oc"],
    "slavic": ["ru", "uk", "be", "pl", "cs", "sk", "bg", "mk", "sr", "hr", "sl", "bs"],
    "uralic": ["fi", "et", "hu"],
    "baltic": ["lt", "lv"],
    "celtic": ["ga", "cy", "br", "gd"],
    "turkic": ["tr", "az", "kk", "uz", "ky", "tk"],
    "indic": ["hi", "ur", "bn", "mr", "ne", "pa", "gu"],
    "semitic": ["ar", "he", "mt", "am"],
}
FAMILY_OF = {code: family for family, codes in FAMILIES.items() for code in codes}
#: Letters fall to lower case; all that is no letter in ASCII becomes a blank.
_LETTERS = bytes(b + 32 if 65 <= b <= 90 else b if 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def features(raw: bytes, at: np.ndarray) -> np.ndarray:
    """One normalised row a text."""
    n = len(at) - 1
    x = np.frombuffer(raw.translate(_LETTERS), np.uint8).astype(np.uint32)
    counts = np.zeros((n, FEATURES), np.float32)
    if len(x) > 2:
        after = np.concatenate(([False], x[:-1] == 0xC3))
        x = np.where(after & (x >= 0x80) & (x <= 0x9E) & (x != 0x97), x + 0x20, x)
        gram = (x[:-2] << 16) | (x[1:-1] << 8) | x[2:]
        slot = ((gram * np.uint32(2654435761)) >> np.uint32(20)).astype(np.int64)
        blank = (x[:-2] == 32) & (x[1:-1] == 32) | (x[1:-1] == 32) & (x[2:] == 32)
        doc = np.repeat(np.arange(n), np.diff(at))
        within = (doc[:-2] == doc[2:]) & ~blank
        flat = np.bincount(doc[:-2][within] * FEATURES + slot[within], minlength=n * FEATURES)
        counts = np.sqrt(flat.reshape(n, FEATURES)).astype(np.float32)
    return counts / np.maximum(np.sqrt((counts * counts).sum(1, keepdims=True)), 1e-9)


def svm(x: np.ndarray, y: np.ndarray, weight: np.ndarray, l2: float = 1e-3, rounds: int = 150) -> tuple[np.ndarray, float]:
    """Linear machine for y in {-1, 1}: squared hinge with an L2 penalty, by accelerated gradient descent."""
    n, d = x.shape
    w, b = np.zeros(d), 0.0
    vw, vb = w.copy(), b
    weight = weight / weight.sum()
    step = 1.0 / (4.0 + l2)  # rows have norm 1 and a constant 1
    t = 1.0
    for _ in range(rounds):
        slack = np.maximum(0, 1 - y * (x @ vw + vb)) * weight * y
        nw = vw + step * (2 * (slack @ x) - l2 * vw)
        nb = vb + step * 2 * slack.sum()
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        vw, vb = nw + (t - 1) / t2 * (nw - w), nb + (t - 1) / t2 * (nb - b)
        w, b, t = nw, nb, t2
    return w, b


class Machines:
    """One-versus-one machines over named classes; the answer is the class with most wins, margins settle ties."""

    def __init__(self, x: np.ndarray, labels: np.ndarray):
        self.classes = sorted(set(labels))
        self.pairs, ws, bs = [], [], []
        for i, a in enumerate(self.classes):
            for j in range(i + 1, len(self.classes)):
                take = (labels == a) | (labels == self.classes[j])
                y = np.where(labels[take] == a, 1.0, -1.0)
                share = np.where(y > 0, 0.5 / (y > 0).sum(), 0.5 / (y < 0).sum())  # classes weigh the same
                w, b = svm(x[take], y, share)
                self.pairs.append((i, j))
                ws.append(w)
                bs.append(b)
        self.w = np.array(ws).T if ws else np.zeros((x.shape[1], 0))
        self.b = np.array(bs)

    def answer(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Index of the class and its share of certainty in 0 to 1."""
        k = len(self.classes)
        if k == 1:
            return np.zeros(len(x), np.int64), np.ones(len(x))
        margin = x @ self.w + self.b
        sure = 1 / (1 + np.exp(-4 * margin))
        votes, soft = np.zeros((len(x), k)), np.zeros((len(x), k))
        for p, (i, j) in enumerate(self.pairs):
            votes[:, i] += margin[:, p] >= 0
            votes[:, j] += margin[:, p] < 0
            soft[:, i] += sure[:, p]
            soft[:, j] += 1 - sure[:, p]
        best = (votes + soft / (2 * k)).argmax(1)
        return best, soft[np.arange(len(x)), best] / (k - 1)


class Model:
    def __init__(self, x: np.ndarray, langs: np.ndarray):
        family = np.array([FAMILY_OF.get(v, v) for v in langs], object)
        self.top = Machines(x, family)
        self.within = [Machines(x[family == f], langs[family == f]) for f in self.top.classes]

    def predict(self, x: np.ndarray) -> tuple[list[str], np.ndarray]:
        f, p = self.top.answer(x)
        names = np.empty(len(x), object)
        for k, machines in enumerate(self.within):
            at = np.flatnonzero(f == k)
            if len(at):
                best, q = machines.answer(x[at])
                names[at] = np.array(machines.classes, object)[best]
                p[at] = p[at] * q
        return names.tolist(), p


def train(labelled: DataFrame, *, text: str = "text", lang: str = "lang", id_col: str = "doc_id", per_language: int = PER_LANGUAGE) -> Model | None:
    """Learns from about per_language rows of each language; labelled has no null id or language."""
    counts = {r[0]: r[1] for r in labelled.groupBy(F.col(lang).alias("l")).agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "l").limit(LANGUAGES).collect()}
    if not counts:
        return None
    share = F.lit(0.0)
    for name, n in counts.items():
        share = F.when(F.col(lang) == name, F.lit(min(1.0, per_language / n))).otherwise(share)
    lot = F.pmod(F.xxhash64(F.col(id_col).cast("string")), F.lit(1 << 20)) / float(1 << 20)
    picked = labelled.where(lot < share).select(F.col(id_col).cast("string").alias("id"), F.col(lang).alias("lang"), F.col(text).alias("text"))

    def vectors(batches):
        for b in batches:
            for s in range(0, b.num_rows, 200):
                some = b.slice(s, 200)
                x = features(*utf8(some.column(2))).astype(np.float16)
                yield pa.RecordBatch.from_arrays([some.column(0), some.column(1), pa.array([v.tobytes() for v in x], pa.binary())], names=["id", "lang", "x"])

    rows = picked.mapInArrow(vectors, "id string, lang string, x binary").collect()
    rows = sorted(rows, key=lambda r: (r["id"], r["lang"], r["x"]))
    x = np.frombuffer(b"".join(bytes(r["x"]) for r in rows), np.float16).reshape(len(rows), FEATURES).astype(np.float32)
    seen = x.any(1)
    langs = np.array([r["lang"] for r in rows], object)
    return Model(x[seen], langs[seen]) if seen.any() else None


def predict(docs: DataFrame, model: Model | None, *, text: str = "text", into: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """docs with two more columns, the language and its score; columns of their names are replaced."""
    keep = [c for c in docs.columns if c not in into]
    (letters,) = fresh([*keep, *into], "_letters")
    docs = docs.select(*keep, F.coalesce(F.col(text).rlike("\\p{L}"), F.lit(False)).alias(letters))
    schema = T.StructType([*docs.schema.fields, T.StructField(into[0], T.StringType()), T.StructField(into[1], T.DoubleType())])
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        m = shared.value
        for b in batches:
            for s in range(0, b.num_rows, 250):
                some = b.slice(s, 250)
                real = np.array(some.column(some.num_columns - 1).to_pylist(), bool)
                names, score = ["und"] * len(real), np.zeros(len(real))
                if m is not None:
                    names, score = m.predict(features(*utf8(some.column(some.schema.get_field_index(text)))))
                out = [v if r else "und" for v, r in zip(names, real, strict=True)]
                yield pa.RecordBatch.from_arrays([*some.columns, pa.array(out, pa.string()), pa.array(np.where(real & (m is not None), score, 0.0))], names=[*some.schema.names, *into])

    return docs.mapInArrow(run, schema).drop(letters)


def held_out(id_col: str = "doc_id"):
    """Whether the row is kept from training: crc32 of its id as text leaves 2 when divided by 4."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 4 == 2, F.lit(False))


def language_report(docs: DataFrame, **options) -> DataFrame:
    """Per document: doc_id, held_out, lang_pred, score; learned from rows that are not held out."""
    learn = docs.where(F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & ~held_out())
    model = train(learn, **options)
    return predict(docs.select("doc_id", "text"), model).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


def keep_known(docs: DataFrame, *, min_score: float = 0.0, **options) -> DataFrame:
    """docs but for those whose language can't be told (``und``) or is below min_score."""
    learn = docs.where(F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & ~held_out())
    into = tuple(fresh(docs.columns, "lang_pred", "score"))
    out = predict(docs, train(learn, **options), into=into)
    return out.where((F.col(into[0]) != "und") & (F.col(into[1]) >= min_score)).select(*docs.columns)
