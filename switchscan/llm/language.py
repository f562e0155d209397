"""Language identification in two levels.

Family first: one linear support vector machine for each family against the
rest. Then the languages of the winning family meet one against one, each pair
with a machine trained on that pair alone; most wins decide, summed margins
break ties. Features are hashed letter n-grams of the whole text, in square-root
scale and unit length, so the length of a text does not matter.

Models are fitted on at most ``TRAIN_ROWS`` rows a language (a documented
bound); every text is classified whole, however long. Defined results: null text
and text without a letter are ``und`` with score 0; with no labelled rows all
texts are ``und``; with one language every text is of that language; a null id
is in the learning folds but gets its result like any other row, and ids keep
all their bits; equal texts get equal results, and are learned from once;
languages of equal votes are told apart by their summed margins, then by name;
other columns are ignored; empty tables give no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from switchscan.llm.linear import bounded_sample, fit_sigmoid, fit_svm, fold, squash

#: Language families by ISO 639-1 code. A code that is not listed is a family of its own.
FAMILIES = {
    "germanic": "en de nl sv da no nb nn is fy lb af yi",
    "romance": "fr es it pt ro ca gl oc la",
    "slavic": "ru uk be pl cs sk sl hr sr bs bg mk",
    "uralic": "fi et hu",
    "turkic": "tr az kk uz tk ky tt",
    "semitic": "ar he mt am",
    "indo-iranian": "hi ur bn pa gu mr ne fa ku ps",
    "sino-tibetan": "zh my bo",
}
SLOTS = 4096
TRAIN_ROWS = 800
_BLANK = np.arange(256, dtype=np.uint8)
_BLANK[[i for i in range(128) if not chr(i).isalpha()]] = 32


def family_of(lang: str) -> str:
    return next((f for f, codes in FAMILIES.items() if lang in codes.split()), lang)


def has_letter(text: str) -> bool:
    return any(map(str.isalpha, text))


def profile(text: str) -> np.ndarray:
    """Unit vector of hashed 1- to 4-grams of bytes; what is not a letter counts as a blank."""
    b = _BLANK[np.frombuffer(f" {text.lower()} ".encode(errors="replace"), np.uint8)].astype(np.uint32)
    counts = np.bincount(b & 255, minlength=SLOTS).astype(np.float64)
    code = b
    for n in (2, 3, 4):
        if len(b) < n:
            break
        code = code[:-1] * np.uint32(256) + b[n - 1 :]
        counts += np.bincount((code * np.uint32(2654435761) + np.uint32(n * 40503)) >> np.uint32(20), minlength=SLOTS)
    counts[32] = 0  # blanks
    x = np.sqrt(counts)
    return (x / (np.linalg.norm(x) or 1.0)).astype(np.float32)


class LanguageModel:
    def __init__(self, langs: list[str], families: dict[str, list[str]], top: dict, pairs: dict):
        self.langs, self.families, self.top, self.pairs = langs, families, top, pairs

    @staticmethod
    def fit(x: np.ndarray, lang: list[str]) -> "LanguageModel":
        langs = sorted(set(lang))
        families: dict[str, list[str]] = {}
        for code in langs:
            families.setdefault(family_of(code), []).append(code)
        every = np.arange(x.shape[1])
        at = np.asarray(lang)
        fam = np.asarray([family_of(code) for code in lang])

        def machine(rows: np.ndarray, y: np.ndarray):
            """Rows of ``x`` are looked at where they are, never copied together."""
            w = fit_svm([(every, x[i]) for i in rows], y, x.shape[1], c=4.0, rounds=12)
            margins = np.array([float(x[i] @ w[:-1]) for i in rows]) + w[-1]
            return w.astype(np.float32), fit_sigmoid(margins, y)

        whole = np.arange(len(x))
        top = {f: machine(whole, np.where(fam == f, 1.0, -1.0)) for f in families} if len(families) > 1 else {}
        pairs = {}
        for codes in families.values():
            for a, b in combinations(codes, 2):
                rows = np.flatnonzero((at == a) | (at == b))
                pairs[a, b] = machine(rows, np.where(at[rows] == a, 1.0, -1.0))
        return LanguageModel(langs, families, top, pairs)

    def predict(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(language, score) of each row."""
        n = len(x)
        names = list(self.families)
        if self.top:
            p = np.stack([squash(x @ self.top[f][0][:-1] + self.top[f][0][-1], self.top[f][1]) for f in names], 1)
        else:
            p = np.ones((n, 1))
        best = p.argmax(1)
        lang, score = np.empty(n, object), p.max(1)
        for k, f in enumerate(names):
            rows = np.flatnonzero(best == k)
            codes = self.families[f]
            if len(rows) == 0:
                continue
            wins, sums = np.zeros((len(rows), len(codes))), np.zeros((len(rows), len(codes)))
            for (a, b), (w, sigmoid) in ((ab, m) for ab, m in self.pairs.items() if ab[0] in codes and ab[1] in codes):
                q = squash(x[rows] @ w[:-1] + w[-1], sigmoid)
                i, j = codes.index(a), codes.index(b)
                wins[:, i] += q >= 0.5
                wins[:, j] += q < 0.5
                sums[:, i] += q
                sums[:, j] += 1 - q
            pick = (wins + sums / (len(codes) + 1)).argmax(1)
            lang[rows] = np.asarray(codes, object)[pick]
            if len(codes) > 1:
                score[rows] *= sums[np.arange(len(rows)), pick] / (len(codes) - 1)
        return lang, np.clip(score, 0.0, 1.0)


def train(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", held_out: int | None = 1) -> LanguageModel | None:
    """Learned from at most ``TRAIN_ROWS`` different texts a language: no more reach the driver, and repeated rows count once."""
    rows = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).rlike("\\p{L}"))
    if held_out is not None:
        rows = rows.where(fold(F.col(id_col)) != held_out)

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            known = [(lang, profile(t).astype(np.float16).tobytes()) for lang, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()) if has_letter(t)]
            yield pa.RecordBatch.from_pydict({"lang": pa.array([k[0] for k in known], pa.string()), "x": pa.array([k[1] for k in known], pa.binary())})

    rows = rows.select(F.col(lang_col).cast("string").alias("lang"), F.col(text_col).alias("text"))
    got = bounded_sample(rows, "lang", "text", TRAIN_ROWS).select("lang", "text").mapInArrow(features, "lang string, x binary").collect()
    if not got:
        return None
    got.sort(key=lambda r: (r.lang, bytes(r.x)))
    lang, x = [r.lang for r in got], np.empty((len(got), SLOTS), np.float32)
    while got:
        x[len(got) - 1] = np.frombuffer(bytes(got.pop().x), np.float16)
    return LanguageModel.fit(x, lang)


def identify(docs: DataFrame, model: LanguageModel | None, *, text_col: str = "text", pred: str = "lang_pred", score_col: str = "score") -> DataFrame:
    """``docs`` with two columns more (columns of their names are replaced); the others are handed through as they are."""
    cols = [c for c in docs.columns if c.lower() not in (pred.lower(), score_col.lower())]
    held = docs.select(*[F.col(f"`{c}`") for c in cols])
    if model is None:
        return held.select("*", F.lit("und").alias(pred), F.lit(0.0).alias(score_col))
    schema = T.StructType([*held.schema.fields, T.StructField(pred, T.StringType()), T.StructField(score_col, T.DoubleType())])
    shared, at = docs.sparkSession.sparkContext.broadcast(model), cols.index(text_col)

    def classify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.num_rows
            lang, score = np.full(n, "und", object), np.zeros(n)
            for i in range(0, n, 512):
                texts = batch.column(at).slice(i, 512).to_pylist()
                rows = [k for k, t in enumerate(texts) if t is not None and has_letter(t)]
                if rows:
                    own = i + np.asarray(rows)
                    lang[own], score[own] = shared.value.predict(np.stack([profile(texts[k]) for k in rows]))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(lang, pa.string()), pa.array(score, pa.float64())], names=[*batch.schema.names, pred, score_col])

    return held.mapInArrow(classify, schema)


def identify_languages(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """(doc_id, held_out, lang_pred, score) of every document, learned from the folds that are not held out."""
    model = train(docs, id_col=id_col, text_col=text_col, lang_col=lang_col)
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    return identify(rows, model).select("doc_id", (fold(F.col("doc_id")) == 1).alias("held_out"), "lang_pred", "score")
