"""Language identification with blended-spectrum n-gram presence kernels.

The kernel of two texts is the number of distinct n-grams (of one to three UTF-8 bytes of the lower-cased letters) that
both contain, over the root of the product of their own numbers. Kernel ridge regression, one language against the
rest, is solved on Nystroem landmarks: with C the kernel between training texts and landmarks and W that among
landmarks, the coefficients are (C'C + r W)^-1 C'Y. A text's scores are its presence row times one matrix, since
landmarks times coefficients is folded into a weight for each n-gram and language before scoring; n-grams that no
landmark holds have no weight and no row.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

UNKNOWN = "und"
#: Bounds of what a model is fitted to: texts for each language, landmarks over all (one a language at least), languages.
TEXTS_PER_LANGUAGE, LANDMARKS, MAX_LANGUAGES = 300, 192, 1000
RIDGE = 1e-2

_FOLD = bytes(c if 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def presence(text: str) -> np.ndarray:
    """Sorted codes of the distinct n-grams of one to three bytes in the whole text; anything but letters counts as a blank.

    A code is the bytes behind a leading one, so n-grams of different lengths and bytes never share a code.
    """
    data = np.frombuffer(b" " + text.lower().encode("utf-8", "replace").translate(_FOLD) + b" ", np.uint8)
    flags = np.zeros(1 << 16, bool)
    ones, threes = np.zeros(256, bool), []
    for lo in range(0, len(data), 1 << 20):  # bounded memory for texts of any length
        part = data[lo : lo + (1 << 20) + 2].astype(np.uint32)
        pair = (part[:-1] << np.uint32(8)) | part[1:]
        ones[part] = True
        flags[pair] = True
        if len(part) > 2:
            threes.append(np.unique((pair[:-1] << np.uint32(8)) | part[2:]))
    three = np.unique(np.concatenate(threes)) if len(threes) > 1 else threes[0] if threes else np.zeros(0, np.uint32)
    return np.concatenate([np.flatnonzero(ones) + (1 << 8), np.flatnonzero(flags) + (1 << 16), three.astype(np.int64) + (1 << 24)])


def has_letter(text: str | None) -> bool:
    return isinstance(text, str) and any(c.isalpha() for c in text)


def is_held_out(id_: Column) -> Column:
    """Whether the checksum of an id as text leaves 2 when divided by 4; a null id is not held out."""
    return F.coalesce(F.crc32(id_.cast("string").cast("binary")) % 4 == 2, F.lit(False))


@dataclass
class Model:
    languages: list[str]
    codes: np.ndarray  # sorted codes of the n-grams with a weight
    weights: np.ndarray  # a row for each code and a last row of zeros, a column for each language

    def scores(self, texts: list[str]) -> np.ndarray:
        """Raw scores of one batch of texts: rows of normalised presence times the weights."""
        if not texts:
            return np.zeros((0, len(self.languages)))
        columns = [presence(t) for t in texts]
        size = np.array([len(c) for c in columns])
        starts = np.concatenate([[0], np.cumsum(size)[:-1]])
        sums = np.add.reduceat(self.weights[_rows(self.codes, np.concatenate(columns))], starts, axis=0)
        return sums / np.sqrt(size)[:, None]


def _rows(codes: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """The place of each wanted code among ``codes``; their number for one that is not there."""
    at = np.searchsorted(codes, wanted)
    at[at == len(codes)] = 0
    return np.where(codes[at] == wanted, at, len(codes)) if len(codes) else np.zeros(len(wanted), np.int64)


def fit(texts: list[str], langs: list[str], landmarks: int = LANDMARKS, ridge: float = RIDGE) -> Model:
    """One-versus-rest kernel ridge regression on ``landmarks`` texts.

    The landmarks are taken in turn from the languages, in the order given; where there are more languages than
    landmarks, each language still has one.
    """
    names = sorted(set(langs))
    if not names:
        return Model([], np.zeros(0, np.int64), np.zeros((1, 0), np.float32))
    columns = [presence(t) for t in texts]
    place: dict[str, int] = {}
    turn = []
    for lang in langs:
        turn.append(place.setdefault(lang, 0))
        place[lang] += 1
    chosen = sorted(range(len(texts)), key=lambda i: (turn[i], langs[i]))[: max(landmarks, len(names))]
    codes = np.unique(np.concatenate([columns[i] for i in chosen]))
    base = np.zeros((len(codes) + 1, len(chosen)), np.float32)  # n-gram x landmark
    for j, i in enumerate(chosen):
        base[_rows(codes, columns[i]), j] = 1 / np.sqrt(len(columns[i]))
    c = np.array([base[_rows(codes, x)].sum(0, dtype=np.float64) / np.sqrt(len(x)) for x in columns])
    w = c[chosen]
    y = np.array([[1.0 if lang == name else -1.0 for name in names] for lang in langs])
    balance = np.array([1 / (len(names) * place[lang]) for lang in langs])[:, None]
    a = np.linalg.solve(c.T @ (balance * c) + ridge * w / len(texts) + 1e-9 * np.eye(len(chosen)), c.T @ (balance * y))
    return Model(names, codes, base @ a.astype(np.float32))


def training_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", per_language: int = TEXTS_PER_LANGUAGE, max_languages: int = MAX_LANGUAGES) -> pd.DataFrame:
    """The labelled texts to fit: of each language those with the smallest hash of their id among rows not held out.

    Reads all labels, but texts only of the rows chosen: at most ``per_language`` of each language. No language is left
    out; a table with more than ``max_languages`` is refused by an error. Rows with a null id, label or text are not
    learned from.
    """
    fair = docs.filter(F.col(id_col).isNotNull() & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).filter(~is_held_out(F.col(id_col)))
    wanted = fair.groupBy(F.col(lang_col).alias("lang")).agg(F.count(F.lit(1)).alias("n"))
    # a hash threshold with fourfold room for each language keeps the exact choice below small
    room = F.least(F.lit(1.0), F.lit(4.0 * per_language) / F.col("n"))
    limits = {r["lang"]: r["room"] for r in wanted.select("lang", room.alias("room")).limit(max_languages + 1).collect()}
    if not limits:
        return pd.DataFrame({"lang": [], "text": []})
    if len(limits) > max_languages:
        raise ValueError(f"more than {max_languages} languages; raise max_languages, or clean the labels")
    spark = docs.sparkSession
    table = F.broadcast(spark.createDataFrame(list(limits.items()), "lang string, room double"))
    share = (F.pmod(F.xxhash64(F.col(id_col).cast("string")), F.lit(1 << 30)) / float(1 << 30)).alias("share")
    near = fair.select(F.col(id_col).cast("string").alias("id"), F.col(lang_col).alias("lang"), share).join(table, "lang").filter("share < room").toPandas()
    near = near.sort_values(["share", "id"]).groupby("lang").head(per_language)
    ids = [(i,) for i in near["id"].drop_duplicates().tolist()]
    chosen = F.broadcast(spark.createDataFrame(ids, "id string"))
    found = fair.select(F.col(id_col).cast("string").alias("id"), F.col(lang_col).alias("lang"), F.col(text_col).alias("text")).join(chosen, "id", "left_semi").toPandas()
    found = found[found["text"].map(has_letter)] if len(found) else found
    return found.sort_values(["id", "lang", "text"]).groupby("lang").head(per_language).reset_index(drop=True)


def identify(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(id, held_out, lang_pred, score)`` for every whole text.

    ``score`` is the winner's share of a softmax of the scores. Null texts, texts without a letter, and every text when
    no language was learned get ``und`` and score 0; ties go to the first language by name. Ids of any type and size,
    null too, stay as they are, since only texts enter Python. Repeated rows are scored one by one; further columns are
    not read. The model is broadcast once to each executor: a row for each n-gram of the landmarks, a column for each
    language.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("lang_pred string, score double")
    def predict(texts: pd.Series) -> pd.DataFrame:
        model = shared.value
        texts = texts.tolist()
        known = [i for i, t in enumerate(texts) if model.languages and has_letter(t)]
        lang, score = [UNKNOWN] * len(texts), [0.0] * len(texts)
        for lo in range(0, len(known), 256):
            part = known[lo : lo + 256]
            s = model.scores([texts[i] for i in part])
            e = np.exp(4 * (s - s.max(1, keepdims=True)))
            top = s.argmax(1)
            for i, j, p in zip(part, top, e.max(1) / e.sum(1), strict=True):
                lang[i], score[i] = model.languages[j], float(p)
        return pd.DataFrame({"lang_pred": lang, "score": score})

    found = docs.select(F.col(id_col).alias(id_col), is_held_out(F.col(id_col)).alias("held_out"), predict(F.col(text_col)).alias("_found"))
    return found.select(id_col, "held_out", F.col("_found.lang_pred").alias("lang_pred"), F.col("_found.score").alias("score"))


def op5_language_id(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    rows = training_rows(docs)
    return identify(docs, fit(rows["text"].tolist(), rows["lang"].tolist()))
