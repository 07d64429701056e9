"""Language ID: sparse multinomial logistic regression on TF-IDF character n-grams.

N-grams of one to three letters are hashed into a fixed number of columns.
Document frequencies come from all learning rows, by one distributed pass.
The classifier is fitted with follow-the-regularised-leader steps and an
elastic-net penalty on a sample of at most about `bound` labelled rows, spread over the languages, and of at most about `SAMPLE_BYTES` of vectors; a
tenth of it is kept aside to fit the temperature that calibrates the scores.

Texts without a letter, empty ones and null ones are `und` with score 0.  Rows
with null language are never learned from.  Very long texts are read whole.
Ties: the smaller language name.  Without learning rows all are `und`.  Repeated rows keep a row each.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closegroups.llm.common import checked, crc_of

BITS = 13
COLUMNS = 1 << BITS
BOUND = 12_000  # rows that the classifier is fitted on, about
SAMPLE_BYTES = 128 << 20  # of their vectors, about: fewer rows where texts are long
ENTRY = 6  # bytes of a vector's entry
MAX_LANGUAGES = 500
FOLDS, HELD = 4, 2
MULTIPLIERS = (2654435761, 2246822519, 3266489917)  # odd numbers that spread the hashes

PREDICTED = "doc_id long, held_out boolean, lang_pred string, score double"


def letters(text: str) -> np.ndarray:
    """Code points of the lower-cased text with runs of other characters as one blank; empty without a letter."""
    x = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint32)
    is_letter = ((x >= 97) & (x <= 122)) | (x >= 0xC0)
    x = np.where(is_letter, x, 32).astype(np.uint32)
    keep = np.ones(len(x), bool)
    keep[1:] = is_letter[1:] | is_letter[:-1]
    return x[keep]


def counts_of(text: str) -> np.ndarray:
    """Counts of hashed n-grams, n = 1, 2, 3, over the whole text."""
    x = letters(text)
    out = np.zeros(COLUMNS, np.int64)
    h = np.zeros(len(x), np.uint32)
    for n, odd in enumerate(MULTIPLIERS, 1):
        if len(x) < n:
            break
        h = (h[: len(x) - n + 1] * np.uint32(31) + x[n - 1 :]) * np.uint32(odd)
        out += np.bincount(h >> np.uint32(32 - BITS), minlength=COLUMNS)
    return out


def weighted(columns: np.ndarray, counts: np.ndarray, idf: np.ndarray) -> np.ndarray:
    v = np.log1p(counts) * idf[columns]
    size = np.sqrt((v * v).sum())
    return v / size if size else v


def has_letter(text: str) -> bool:
    return any(c.isalpha() for c in text)


class Ftrl:
    """Per-coordinate proximal steps for a softmax over k classes."""

    def __init__(self, k: int, alpha: float = 1.0, beta: float = 1.0, l1: float = 0.2, l2: float = 1e-4):
        self.z, self.n = np.zeros((COLUMNS + 1, k)), np.zeros((COLUMNS + 1, k))
        self.alpha, self.beta, self.l1, self.l2 = alpha, beta, l1, l2

    def rows(self, at) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        return np.where(np.abs(z) <= self.l1, 0.0, -(z - np.sign(z) * self.l1) / ((self.beta + np.sqrt(n)) / self.alpha + self.l2))

    def step(self, columns: np.ndarray, x: np.ndarray, y: int) -> None:
        w = self.rows(columns)
        p = softmax(x @ w)
        p[y] -= 1
        g = x[:, None] * p
        n = self.n[columns]
        self.z[columns] += g - (np.sqrt(n + g * g) - np.sqrt(n)) / self.alpha * w
        self.n[columns] = n + g * g


def softmax(a: np.ndarray) -> np.ndarray:
    e = np.exp(a - a.max(axis=-1, keepdims=True))
    return e / e.sum(axis=-1, keepdims=True)


def with_bias(columns: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return np.append(columns, COLUMNS), np.append(x, 1.0)


def fit(samples: list[tuple[np.ndarray, np.ndarray, int]], idf: np.ndarray, k: int, epochs: int = 3) -> tuple[np.ndarray, float]:
    """Weights and temperature from (columns, counts, class) rows in a fixed order."""
    rows = [(*with_bias(c, weighted(c, t, idf)), y) for c, t, y in samples]
    order = np.random.default_rng(7).permutation(len(rows))
    cut = max(1, len(rows) // 10) if len(rows) >= 20 else 0
    model = Ftrl(k)
    for _ in range(epochs):
        for i in order[cut:]:
            model.step(*rows[i])
    w = model.rows(slice(None))
    if not cut:
        return w, 1.0
    logits = np.array([x @ w[c] for c, x, _ in (rows[i] for i in order[:cut])])
    truth = np.array([rows[i][2] for i in order[:cut]])
    loss = lambda t: -np.log(softmax(logits / t)[np.arange(cut), truth] + 1e-12).mean()
    return w, float(min(np.geomspace(0.05, 5, 60), key=loss))


def learning_rows(docs: DataFrame) -> DataFrame:
    crc = crc_of(F.col("doc_id"))
    return docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (F.coalesce(crc, F.lit(0)) % FOLDS != HELD)).select("doc_id", "text", "lang")


def document_frequencies(rows: DataFrame) -> np.ndarray:
    """How many rows hold each column, over all rows."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(COLUMNS, np.int64)
        for b in batches:
            for t in b.column(0):
                total += counts_of(t.as_py()) > 0
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(COLUMNS)), pa.array(total)], ["col", "n"])

    got = rows.select("text").mapInArrow(count, "col long, n long").groupBy("col").agg(F.sum("n").alias("n")).collect()
    out = np.zeros(COLUMNS)
    for r in got:  # one row for each of a fixed number of columns
        out[r.col] = r.n
    return out


def train(docs: DataFrame, bound: int = BOUND) -> dict:
    """A model (languages, idf, weights, temperature) from the learning rows."""
    rows = learning_rows(docs)
    entries = F.least(F.length("text") * len(MULTIPLIERS), F.lit(COLUMNS))
    found = rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.avg(entries).alias("entries")).orderBy("lang").limit(MAX_LANGUAGES + 1).collect()
    sizes = {r.lang: r.n for r in found}
    if len(sizes) > MAX_LANGUAGES:
        raise ValueError(f"more than {MAX_LANGUAGES} languages")
    if not sizes:
        return {"languages": []}
    df = document_frequencies(rows)
    idf = np.log((1 + sum(sizes.values())) / (1 + df)) + 1
    languages = sorted(sizes)
    most = {r.lang: min(bound, SAMPLE_BYTES / ENTRY / max(1.0, r.entries)) / len(sizes) for r in found}
    share = F.create_map(*[x for lang, n in sizes.items() for x in (F.lit(lang), F.lit(min(1.0, most[lang] / n)))])
    sample = rows.where((F.crc32(F.concat(F.lit("sample"), F.col("doc_id").cast("string")).cast("binary")) / float(1 << 32)) < share[F.col("lang")])

    def vectors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cols, vals = [], []
            for t in b.column(1):
                c = counts_of(t.as_py())
                nz = np.flatnonzero(c)
                cols.append(nz.astype(np.uint16).tobytes())
                vals.append(c[nz].astype(np.int32).tobytes())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(cols, pa.binary()), pa.array(vals, pa.binary())], ["doc_id", "lang", "cols", "vals"])

    got = sample.select("doc_id", "text", "lang").mapInArrow(vectors, "doc_id long, lang string, cols binary, vals binary").collect()
    of = {x: i for i, x in enumerate(languages)}
    samples = [(np.frombuffer(r.cols, np.uint16).astype(np.int32), np.frombuffer(r.vals, np.int32), of[r.lang]) for r in sorted(got, key=lambda r: (r.doc_id is None, r.doc_id, r.cols))]
    w, t = fit(samples, idf, len(languages))
    return {"languages": languages, "idf": idf.astype(np.float32), "weights": w.astype(np.float32), "temperature": t}


def predict(docs: DataFrame, model: dict) -> DataFrame:
    """PREDICTED for every row."""
    shipped = docs.sparkSession.sparkContext.broadcast(checked(pickle.dumps(model), "the language model"))

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = pickle.loads(shipped.value)
        languages = m["languages"]
        for b in batches:
            langs, scores = [], []
            for t in b.column(2):
                text = t.as_py()
                if not languages or not text or not has_letter(text):
                    langs.append("und")
                    scores.append(0.0)
                    continue
                c = counts_of(text)
                nz = np.flatnonzero(c)
                cols, x = with_bias(nz, weighted(nz, c[nz], m["idf"]))
                p = softmax(x @ m["weights"][cols] / m["temperature"])
                best = int(p.argmax())
                langs.append(languages[best])
                scores.append(min(1.0, float(p[best])))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(langs, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])

    held = F.coalesce(crc_of(F.col("doc_id")) % FOLDS == HELD, F.lit(False))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), held.alias("held_out"), F.col("text").cast("string").alias("text")).mapInArrow(read, PREDICTED)


def identified(docs: DataFrame) -> DataFrame:
    return predict(docs, train(docs))
