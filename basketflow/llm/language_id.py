"""Language identification in two steps: the family first, then one-versus-one linear SVMs inside it.

Features are hashed byte n-grams of the whole lower-cased text with everything but letters blanked. At each step a linear
support vector machine stands for each pair of classes; the class with the most votes wins, then the larger margin sum.

Defined cases: a null text or one without a letter gives ``und`` and score 0; a language that the family table doesn't list
is a family of its own; with no labelled rows every text is ``und``; repeated rows are each predicted; ``lang``, ``source``
and ``doc_id`` are never inputs of a prediction.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from basketflow.llm import text_arrays as ta
from basketflow.llm.common import bounded_batches
from basketflow.session import cut

DIMS = 4096
ORDERS = (1, 2, 3, 4)
#: The bounds on the rows that a model is fitted on: for each language, and for all of them. With more languages than their
#: quotient, all languages still take part, each with fewer rows.
SAMPLE_PER_LANG, SAMPLE_ROWS = 500, 16_000

#: Families of closely related languages (ISO 639-1 codes).
FAMILIES = {
    "germanic": ("en", "de", "nl", "sv", "da", "no", "is", "af"),
    "romance": ("fr", "es", "it", "pt", "ro", "ca", "gl"),
    "slavic": ("ru", "uk", "be", "bg", "pl", "cs", "sk", "sr", "hr", "sl", "mk"),
    "uralic": ("fi", "et", "hu"),
    "indic": ("hi", "bn", "mr", "ne", "ur", "pa", "gu"),
    "turkic": ("tr", "az", "kk", "uz"),
}
_FAMILY = {lang: family for family, langs in FAMILIES.items() for lang in langs}

_LETTER = np.full(256, 0x20, dtype=np.uint8)
_LETTER[0x61:0x7B] = np.arange(0x61, 0x7B)
_LETTER[0x80:] = np.arange(0x80, 0x100)


def family_of(lang: str) -> str:
    return _FAMILY.get(lang, f"only:{lang}")


def features(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(unit rows of hashed n-gram weights, whether the text has a letter)."""
    lower = pc.utf8_lower(column.fill_null(""))
    has = pc.match_substring_regex(lower, r"\p{L}").to_numpy(zero_copy_only=False).astype(bool)
    raw, off = ta.flat(lower)
    codes = _LETTER[raw].astype(np.uint32)
    out = np.zeros((len(column), DIMS), dtype=np.float32)
    grams = []
    rolled = np.zeros(len(codes), dtype=np.uint32)
    for n in range(1, max(ORDERS) + 1):
        rolled = rolled[: len(codes) - n + 1] * np.uint32(257) + codes[n - 1 :] if n > 1 else codes.copy()
        if n in ORDERS:
            h = (rolled + np.uint32(n * 7919)) * np.uint32(2654435761)
            grams.append((n, (h >> np.uint32(20)).astype(np.int32)))
    for i in range(len(column)):
        a, b = off[i], off[i + 1]
        if has[i]:
            for n, h in grams:
                if b - a >= n:
                    out[i] += np.bincount(h[a : b - n + 1], minlength=DIMS)
    np.sqrt(out, out=out)
    out /= np.maximum(np.sqrt((out * out).sum(1, keepdims=True)), 1e-12)
    return out, has


def fit_svm(x: np.ndarray, y: np.ndarray, c: float = 10.0, epochs: int = 12, seed: int = 7) -> np.ndarray:
    """Weights and bias of a linear SVM (squared hinge) by dual coordinate descent; y is +1 or -1."""
    n, d = x.shape
    rng = np.random.default_rng(seed)
    w, alpha = np.zeros(d + 1), np.zeros(n)
    q = (x * x).sum(1) + 1.0 + 0.5 / c
    for _ in range(epochs):
        for i in rng.permutation(n):
            g = y[i] * (x[i] @ w[:d] + w[d]) - 1 + alpha[i] * 0.5 / c
            new = max(alpha[i] - g / q[i], 0.0)
            if new != alpha[i]:
                step = (new - alpha[i]) * y[i]
                w[:d] += step * x[i]
                w[d] += step
                alpha[i] = new
    return w


@dataclass
class PairwiseSVM:
    """One linear SVM for each pair of classes."""

    classes: list[str]
    pairs: list[tuple[int, int]] = field(default_factory=list)
    weights: np.ndarray | None = None

    @classmethod
    def fit(cls, x: np.ndarray, y: list[str]) -> PairwiseSVM:
        model, labels = cls(sorted(set(y))), np.array(y)
        rows = []
        for i in range(len(model.classes)):
            for j in range(i + 1, len(model.classes)):
                at = np.flatnonzero((labels == model.classes[i]) | (labels == model.classes[j]))
                rows.append(fit_svm(x[at].astype(np.float64), np.where(labels[at] == model.classes[i], 1.0, -1.0)))
                model.pairs.append((i, j))
        if rows:
            model.weights = np.array(rows).T.astype(np.float32)
        return model

    def predict(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(class number, confidence between 0 and 1)."""
        if self.weights is None:
            return np.zeros(len(x), dtype=int), np.ones(len(x))
        m = x @ self.weights[:-1] + self.weights[-1]
        k = len(self.classes)
        votes, sums, least = np.zeros((len(x), k)), np.zeros((len(x), k)), np.full((len(x), k), np.inf)
        for p, (i, j) in enumerate(self.pairs):
            votes[:, i] += m[:, p] > 0
            votes[:, j] += m[:, p] <= 0
            sums[:, i] += m[:, p]
            sums[:, j] -= m[:, p]
            least[:, i] = np.minimum(least[:, i], m[:, p])
            least[:, j] = np.minimum(least[:, j], -m[:, p])
        best = np.argmax(votes + 1e-3 * np.tanh(sums), axis=1)
        margin = least[np.arange(len(x)), best]
        return best, 1 / (1 + np.exp(-np.clip(3 * margin, -30, 30)))


@dataclass
class LanguageModel:
    family: PairwiseSVM
    inside: dict[str, PairwiseSVM]

    @classmethod
    def fit(cls, x: np.ndarray, langs: list[str]) -> LanguageModel:
        families = [family_of(v) for v in langs]
        inside = {}
        for f in sorted(set(families)):
            at = [i for i, v in enumerate(families) if v == f]
            inside[f] = PairwiseSVM.fit(x[at], [langs[i] for i in at])
        return cls(PairwiseSVM.fit(x, families), inside)

    def predict(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        lang, score = np.full(len(x), "und", dtype=object), np.zeros(len(x))
        if not self.family.classes or not len(x):
            return lang, score
        which, sure = self.family.predict(x)
        for f, name in enumerate(self.family.classes):
            at = np.flatnonzero(which == f)
            if len(at):
                k, s = self.inside[name].predict(x[at])
                lang[at] = np.array(self.inside[name].classes, dtype=object)[k]
                score[at] = s * sure[at]
        return lang, np.clip(score, 0.0, 1.0)


def held_out(doc_id: Column) -> Column:
    """Whether a document is kept from training: crc32 of its id as text is a multiple of 5."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def train(docs: DataFrame, per_lang: int = SAMPLE_PER_LANG, at_most: int = SAMPLE_ROWS) -> LanguageModel:
    """Fit on about ``per_lang`` labelled rows of each language and ``at_most`` in all, chosen by a hash of doc_id; held-out
    rows never take part."""
    rows = docs.select("doc_id", "text", "lang").where(~held_out(F.col("doc_id")) & F.col("lang").isNotNull() & F.col("text").isNotNull())
    counts = cut(rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")))
    langs = counts.count()
    if not langs:
        return LanguageModel(PairwiseSVM([]), {})
    share = F.least(F.lit(1.0), F.lit(min(per_lang, at_most / langs)) / F.col("n"))
    drawn = F.pmod(F.xxhash64(F.col("doc_id"), F.lit("language sample")), F.lit(1_000_003))
    # A row for each language, sent whole to every task as long as there are no more of them than rows to fit on.
    chosen = rows.join(F.broadcast(counts) if langs <= at_most else counts, "lang").where(drawn < share * 1_000_003)

    def make(batches):
        for b in ta.pieces(batches, 0):
            x, has = features(b.column(0))
            at = np.flatnonzero(has)
            yield pa.RecordBatch.from_arrays([b.column(1).take(pa.array(at)).cast(pa.string()), pa.array([x[i].astype(np.float16).tobytes() for i in at], pa.binary())], ["lang", "x"])

    got = bounded_batches(chosen.select("text", "lang")).mapInArrow(make, "lang string, x binary").collect()
    if not got:
        return LanguageModel(PairwiseSVM([]), {})
    got.sort(key=lambda r: (r["lang"], bytes(r["x"])))
    x = np.array([np.frombuffer(r["x"], dtype=np.float16) for r in got]).astype(np.float32)
    return LanguageModel.fit(x, [r["lang"] for r in got])


def identify(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """``docs`` (its column ``text``) with ``lang_pred`` and ``score``; columns of these names are replaced."""
    keep = [c for c in docs.columns if c not in ("lang_pred", "score")]
    text = keep.index("text")
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(*[f"`{c}`" for c in keep]).schema) + ", lang_pred string, score double"

    def run(batches):
        for b in ta.pieces(batches, text):
            x, has = features(b.column(text))
            lang, score = np.full(len(has), "und", dtype=object), np.zeros(len(has))
            at = np.flatnonzero(has)
            lang[at], score[at] = model.predict(x[at])
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(lang, pa.string()), pa.array(score)], [*b.schema.names, "lang_pred", "score"])

    return bounded_batches(docs.select(*[f"`{c}`" for c in keep])).mapInArrow(run, schema)
