"""Language identification (operator 5): hierarchical discrimination with linear support vector machines.

A text becomes counts of hashed letter 1-, 2- and 3-grams (other characters are one blank), scaled to unit length. The
family is decided first, then one-versus-one machines separate the languages of that family; each machine minimises
squared hinge loss. Languages without a known family form one of their own.

Training: texts with a language whose crc32(doc_id) mod 5 is not 0, a sample of about TRAIN_ROWS over all languages
taken by a hash of doc_id, whole texts and two short pieces of each (so that short texts are told as well as long ones).
Defined results: null texts and texts without a letter are `und` with score 0, as is everything when nothing can be
learned; repeated rows each get their own equal row; null doc_id is kept (and not held out); an empty table gives no
rows; lang, source and doc_id are read for training only. Texts of any length are read whole.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from farcell.llm.common import fresh, small_batches, tidy, widened

#: Documents that a model is fitted on, about.
TRAIN_ROWS = 1000
#: Hash buckets of letter n-grams.
BUCKETS = 4096
HELD_OUT, FOLDS = 0, 5
UNKNOWN = "und"
#: Letters read at once.
BLOCK = 1 << 18
# Languages by family.
FAMILIES = {
    "germanic": ("en", "de", "nl", "sv", "da", "no", "nb", "nn", "is", "af", "lb", "fy", "yi"),
    "romance": ("fr", "es", "it", "pt", "ro", "ca", "gl", "oc", "la"),
    "slavic": ("ru", "uk", "be", "pl", "cs", "sk", "sl", "hr", "sr", "bs", "bg", "mk"),
    "uralic": ("fi", "et", "hu"), "turkic": ("tr", "az", "kk", "uz", "ky"), "semitic": ("ar", "he", "mt", "am"),
    "indic": ("hi", "ur", "bn", "mr", "gu", "pa", "ne", "fa"), "sinitic": ("zh", "yue"), "japonic": ("ja",), "koreanic": ("ko",),
}
_FAMILY = {lang: family for family, langs in FAMILIES.items() for lang in langs}
_ALPHA = np.array([chr(c).isalpha() for c in range(0x250)])


def held_out(doc_id: Column, folds: int = FOLDS, fold: int = HELD_OUT) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % folds == fold, F.lit(False))


def counts(text: str) -> np.ndarray:
    """Counts of hashed letter n-grams, as they are."""
    total, text = np.zeros(BUCKETS), text.lower()
    for at in range(0, len(text), BLOCK):
        code = np.frombuffer(text[max(0, at - 2) : at + BLOCK].encode("utf-32-le", "surrogatepass"), np.uint32)
        letter = _ALPHA[np.minimum(code, 0x24F)] | (code >= 0x250)
        code = np.where(letter, code, 32)
        keep = letter.copy()
        keep[1:] |= letter[:-1]  # one blank behind each run of letters
        c = np.concatenate([[32], code[keep]]).astype(np.uint32)
        h = [c * np.uint32(0x9E3779B1)]
        h.append(h[0][:-1] * np.uint32(31) + c[1:] * np.uint32(0x85EBCA6B))
        h.append(h[1][:-1] * np.uint32(31) + c[2:] * np.uint32(0xC2B2AE35))
        for x in h:
            x = x ^ x >> np.uint32(15)
            total += np.bincount((x * np.uint32(0x2C1B3C6D)) >> np.uint32(20), minlength=BUCKETS)
    return total


def unit(x: np.ndarray) -> np.ndarray:
    norm = np.sqrt(x @ x)
    return x / norm if norm else x


def fit_machine(x: np.ndarray, y: np.ndarray, smooth: float = 1e-4, steps: int = 80) -> np.ndarray:
    """Weights and offset (last) of a squared-hinge machine, classes weighed evenly; y is +1 or -1."""
    weigh = np.where(y > 0, 0.5 / max(1, (y > 0).sum()), 0.5 / max(1, (y < 0).sum())).astype(np.float32)
    w = last = np.zeros(x.shape[1] + 1, np.float32)
    rate = 1 / (2 * 2 + smooth)  # unit rows and the offset: curvature is 4 at most
    for k in range(steps):
        v = w + (k / (k + 3)) * (w - last)
        slack = np.maximum(0, 1 - y * (x @ v[:-1] + v[-1])) * weigh * y
        gradient = -2 * np.append(slack @ x, slack.sum()).astype(np.float32) + smooth * v
        last, w = w, v - rate * gradient
    return w


class Hierarchy:
    """Machines for families, then for the languages of each."""

    def __init__(self, x: np.ndarray, langs: list[str]):
        self.langs = sorted(set(langs))
        family = np.array([_FAMILY.get(lang, "other") for lang in langs])
        lang = np.array(langs)
        self.families = sorted(set(family.tolist()))
        self.members = {f: sorted(set(lang[family == f].tolist())) for f in self.families}
        self.pairs: list[tuple[str, str, str]] = []  # level ("" or a family), first class, second class
        weights = []
        for level, names, of, rows in [("", self.families, family, np.ones(len(lang), bool)), *((f, self.members[f], lang, family == f) for f in self.families)]:
            for a, b in combinations(names, 2):
                pick = rows & ((of == a) | (of == b))
                self.pairs.append((level, a, b))
                weights.append(fit_machine(x if pick.all() else x[pick], np.where(of[pick] == a, 1, -1).astype(np.float32)))
        self.weights = np.array(weights, np.float64).reshape(len(weights), BUCKETS + 1)

    def _decide(self, level: str, names: list[str], margins: np.ndarray) -> tuple[str, float]:
        if len(names) == 1:
            return names[0], np.inf
        votes, sums, least = dict.fromkeys(names, 0), dict.fromkeys(names, 0.0), dict.fromkeys(names, np.inf)
        for (own, a, b), m in zip(self.pairs, margins):
            if own == level:
                for name, value in ((a, m), (b, -m)):
                    votes[name] += value > 0
                    sums[name] += value
                    least[name] = min(least[name], value)
        best = max(names, key=lambda n: (votes[n], sums[n], n))
        return best, least[best]

    def predict(self, text: str | None) -> tuple[str, float]:
        if not text or not self.langs or not any(map(str.isalpha, text)):
            return UNKNOWN, 0.0
        margins = self.weights[:, :-1] @ unit(counts(text)) + self.weights[:, -1] if len(self.pairs) else np.zeros(0)
        family, first = self._decide("", self.families, margins)
        lang, second = self._decide(family, self.members[family], margins)
        return lang, float(1 / (1 + np.exp(-4 * min(first, second, 4.0))))


def _samples(text: str) -> list[np.ndarray]:
    """Unit vectors of a whole text and of two short pieces of it."""
    rng = np.random.default_rng(len(text))
    pieces = [text]
    for _ in range(2):
        size = int(rng.integers(25, 250))
        at = int(rng.integers(0, max(1, len(text) - size)))
        pieces.append(text[at : at + size])
    return [unit(counts(p)) for p in pieces if any(map(str.isalpha, p))]


def fit(docs: DataFrame, rows: int = TRAIN_ROWS, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> Hierarchy:
    """The hierarchy, learned from a sample of about `rows` documents that aren't held out."""
    own = small_batches(docs).select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text"), docs[lang_col].cast("string").alias("lang"))
    own = own.where(~held_out(F.col("doc_id"))).where("text is not null and lang is not null")
    sizes = {r["lang"]: r["count"] for r in own.groupBy("lang").count().collect()}  # a row a language
    if not sizes:
        return Hierarchy(np.zeros((0, BUCKETS), np.float32), [])
    share = rows / len(sizes)
    # a share of each language by a hash of the document, so a rare language keeps all its rows
    cut = F.create_map(*[F.lit(v) for lang, n in sizes.items() for v in (lang, min(1.0, share / n))])
    taken = own.where(F.pmod(F.xxhash64("doc_id", "text"), F.lit(1_000_000)) < cut[F.col("lang")] * 1_000_000).select("lang", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [(lang, v.astype(np.float16).tobytes()) for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()) for v in _samples(text)]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.string()), pa.array([r[1] for r in rows], pa.binary())], names=["lang", "vector"])

    table = taken.mapInArrow(run, "lang string, vector binary").orderBy("lang", "vector").toArrow()
    x = np.zeros((table.num_rows, BUCKETS), np.float32)
    for i, v in enumerate(table.column(1)):
        x[i] = np.frombuffer(v.as_buffer(), np.float16)
    return Hierarchy(x, table.column(0).to_pylist())


def predicted(docs: DataFrame, model: Hierarchy, text_col: str = "text", lang_name: str = "lang_pred", score_name: str = "score") -> DataFrame:
    """docs, all columns, and the predicted language and its score."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tidy()
        for batch in batches:
            texts = batch.column(batch.schema.get_field_index(text_col)).to_pylist()
            found = [model.predict(t) for t in texts]
            yield batch.append_column(lang_name, pa.array([f[0] for f in found], pa.string())).append_column(score_name, pa.array([f[1] for f in found], pa.float64()))

    cast = small_batches(docs).withColumn(text_col, docs[text_col].cast("string"))
    return cast.mapInArrow(run, widened(cast.schema, **{lang_name: "string", score_name: "double"}))


def identify(docs: DataFrame, rows: int = TRAIN_ROWS) -> DataFrame:
    """(doc_id, held_out, lang_pred, score) of every row."""
    own = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"])
    return predicted(own, fit(docs, rows)).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def identified_only(docs: DataFrame, rows: int = TRAIN_ROWS) -> DataFrame:
    """The rows of docs whose language can be told, with their own columns."""
    lang, score = fresh(docs, "lang_pred"), fresh(docs, "lang_score")
    return predicted(docs, fit(docs, rows), lang_name=lang, score_name=score).where(F.col(lang) != UNKNOWN).drop(lang, score)
