"""Toxicity: a weighted finite-state pattern grammar over clauses.

Words are mapped to symbols by a lexicon: targets, intent, threats, negation,
reporting verbs, intensifiers, and insults with a weight.  Five small transducers form a cascade, each
reading what the one before it writes: one writes a hit for an insult, one turns a hit into one aimed at a target, one
writes a hit for intent, threat and target in turn, and one each rewrites the hits in the scope of a negation and of reported
speech.  They are composed into one transducer, whose arcs carry the kind of hit that comes out in the end; it runs once over
each clause that holds an insult or threat.  The weight of a path is the sum over its hits of the word's weight, kept apart by kind; a logistic
fit gives the kinds theirs, drawn toward fixed weights, which stand where the labelled rows show no hit of a kind.

The insults' weights, and further word forms and stems with theirs, are learned
from labelled rows: log-odds of a form's presence in toxic texts, kept where chance does
not explain them.  Near copies count once.  The fit uses a sample of about `bound` labelled
rows of each class, weighted to the rates of the classes in the table; labels of the held-out fifth are never read.

Null and empty texts score as texts without a match.  Repeated rows keep a row each.  Null ids
are kept and held out of nothing.  Without labels the built-in lexicon and fixed
weights decide.  Very long texts are read whole.
"""

from __future__ import annotations

import math
import pickle
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closegroups.llm.common import checked, crc_of, saved
from closegroups.llm.neardup import sketch

BOUND = 8_000  # labelled rows of each class that are learned from, about
COPY = 0.25  # of the sketch's keys that near copies share; texts of similarity 0.8 share 0.41 of them, of 0.5 0.06
FOLDS, HELD = 5, 0
STEMS = range(4, 9)
MAX_FORMS = 200_000

# The built-in lexicon.
WORDS = {
    "target": "you your yours he she they him her them this these u du sie ihr er tu vous il elle ils tú usted ustedes él ella ellos",
    "intent": "will shall gonna going werde werden wird vais va vont voy vamos iré",
    "threat": "kill hurt destroy shoot stab beat burn hang töten umbringen vernichten tuer détruire frapper matar destruir golpear",
    "negation": "not never no isn aren wasn without nicht nie kein keine pas jamais sans nunca sin",
    "report": "said says say told wrote writes claimed called according sagte schrieb behauptet dit écrit selon dijo escribió según",
    "strong": "very so really total complete utter such absolutely sehr total absolut très tellement muy tan",
    "insult": "idiot moron stupid scum trash loser pathetic worthless disgusting clown dumb fool imbecile",
}
KINDS = ("plain", "aimed", "negated", "reported", "threat")
DEFAULT = (-3.0, 1.5, 2.0, 0.4, 0.7, 2.0)  # bias and a weight for each kind

TOKEN = re.compile(r"[^\W\d_]+|[.!?;:\n]")
SCORED = "doc_id long, held_out boolean, score double, predicted int, n_clauses int"


# --- transducers: step(state, symbol read) -> (state, symbol written); symbols of hits begin with "!" -----------------


def insults(state, symbol):
    return 0, "!plain" if symbol == "insult" else symbol


def aims(state, symbol, reach=6):
    """A target before a hit in reach aims it."""
    if symbol == "target":
        return reach, symbol
    return max(0, state - 1), "!aimed" if symbol == "!plain" and state else symbol


def threats(state, symbol, reach=5):
    """Intent, then a threat verb, then a target, which becomes the hit."""
    stage, left = state
    if symbol == "intent":
        return (1, reach), symbol
    if symbol == "threat" and stage == 1:
        return (2, reach), symbol
    if symbol == "target" and stage == 2:
        return (0, 0), "!threat"
    return ((stage, left - 1) if left > 1 else (0, 0)), symbol


def negations(state, symbol, reach=3):
    if symbol == "negation":
        return reach, symbol
    return (state if symbol == "strong" else max(0, state - 1)), "!negated" if state and symbol[0] == "!" else symbol


def reports(state, symbol):
    return (1 if symbol == "report" else state), "!reported" if state and symbol[0] == "!" else symbol


CASCADE = ((insults, 0), (aims, 0), (threats, (0, 0)), (negations, 0), (reports, 0))
SYMBOLS = ("other", *WORDS)


def composed(cascade=CASCADE, symbols=SYMBOLS) -> list[list[tuple[int, int]]]:
    """The composition of the cascade as a table: state, symbol of the lexicon -> next state, index into KINDS of the hit written or -1."""
    start = tuple(s for _, s in cascade)
    number, table, todo = {start: 0}, [], [start]
    while todo:
        state, row = todo.pop(0), []
        for symbol in symbols:
            to, tape = [], symbol
            for (step, _), own in zip(cascade, state, strict=True):
                after, tape = step(own, tape)
                to.append(after)
            to = tuple(to)
            if to not in number:
                number[to] = len(number)
                todo.append(to)
            row.append((number[to], KINDS.index(tape[1:]) if tape[0] == "!" else -1))
        table.append(row)
    return table


# --- lexicon -----------------------------------------------------------------------------------------------------


class Lexicon:
    """Symbol and weight of a word form; learned forms are whole words, or stems written with a star."""

    def __init__(self, learned: dict[str, float]):
        self.learned, self.known = learned, {}
        self.fixed = {w: SYMBOLS.index(kind) for kind, words in WORDS.items() for w in words.split()}

    def look(self, word: str) -> tuple[int, float]:
        got = self.known.get(word)
        if got is None:
            forms = [word, *(word[:n] + "*" for n in STEMS if n < len(word))]
            weight = max((self.learned.get(f, 0.0) for f in forms), default=0.0)
            symbol = self.fixed.get(word, 0)
            insult = SYMBOLS.index("insult")
            got = (insult, weight) if weight > 0 else (symbol, 2.0 if symbol == insult and not self.learned else 0.5 if symbol == insult else 0.0)
            if len(self.known) < 500_000:
                self.known[word] = got
        return got


def channels(text: str, lexicon: Lexicon, table) -> tuple[list[float], int]:
    """Summed weights by kind, and the number of matched clauses."""
    sums, clauses = [0.0] * len(KINDS), 0
    insult, threat = SYMBOLS.index("insult"), SYMBOLS.index("threat")
    known, look = lexicon.known, lexicon.look
    clause: list[tuple[int, float]] = []
    live = False

    def run() -> None:
        nonlocal clauses
        state, matched = 0, False
        for symbol, weight in clause:
            state, kind = table[state][symbol]
            if kind >= 0:
                sums[kind] += weight or 1.0
                matched = True
        clauses += matched

    for word in TOKEN.findall(text.lower()):
        if len(word) == 1 and not word.isalpha():
            if live:
                run()
            clause, live = [], False
            continue
        got = known.get(word) or look(word)
        clause.append(got)
        live = live or got[0] == insult or got[0] == threat
    if live:
        run()
    return sums, clauses


# --- learning ----------------------------------------------------------------------------------------------------


def forms_of(text: str) -> set[str]:
    words = {w for w in TOKEN.findall(text.lower()) if len(w) > 2}
    return words | {w[:n] + "*" for w in words for n in STEMS if n < len(w)}


def unlike(rows: list[tuple[int, int, list[int]]]) -> list[int]:
    """Ids of the rows (id, toxic, sketch) that are no near copies of an earlier row of their class: those share under COPY of their keys with it."""
    first, kept = {}, []
    for uid, toxic, keys in rows:
        met = Counter(x for at, key in enumerate(keys) for x in first.get((toxic, at, key), ()))
        if (not keys and (toxic,) in first) or (met and max(met.values()) >= COPY * len(keys)):
            continue
        kept.append(uid)
        if not keys:
            first[(toxic,)] = [uid]
        for at, key in enumerate(keys):
            first.setdefault((toxic, at, key), []).append(uid)
    return kept


def sampled_marks(labels: DataFrame, bound: int) -> DataFrame:
    """(doc_id, toxic, weight) of about `bound` labelled rows of each class, chosen by a hash of their id; the held-out fifth is left out, and the larger label wins.

    The weight is the number of rows of its class that a sampled row stands for, so that the fit sees the classes at their own rates.
    """
    marks = labels.where(F.col("toxic").isNotNull() & (crc_of(F.col("doc_id")) % FOLDS != HELD)).groupBy("doc_id").agg(F.max((F.col("toxic") > 0).cast("int")).alias("toxic"))
    sizes = {r.toxic: r.n for r in marks.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    share = F.when(F.col("toxic") == 1, min(1.0, bound / max(1, sizes.get(1, 0)))).otherwise(min(1.0, bound / max(1, sizes.get(0, 0))))
    taken = marks.where(F.crc32(F.concat(F.lit("sample"), F.col("doc_id").cast("string")).cast("binary")) / float(1 << 32) < share)
    got = {r.toxic: r.n for r in taken.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}  # what the hash took, not what it was asked for
    weight = F.when(F.col("toxic") == 1, sizes.get(1, 0) / max(1, got.get(1, 0))).otherwise(sizes.get(0, 0) / max(1, got.get(0, 0)))
    return taken.withColumn("weight", weight)


def learned_forms(sample: DataFrame) -> dict[str, float]:
    """Log-odds of the forms whose presence in toxic texts chance does not explain."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = (Counter(), Counter())
        for b in batches:
            for text, toxic in zip(b.column(0), b.column(1).to_pylist(), strict=True):
                found[toxic].update(forms_of(text.as_py()))
        forms = list(found[1])
        rest = [f for f in found[0] if f not in found[1]]
        pos, neg = [found[1][f] for f in forms] + [0] * len(rest), [found[0][f] for f in forms + rest]
        yield pa.RecordBatch.from_arrays([pa.array(forms + rest, pa.string()), pa.array(pos, pa.int64()), pa.array(neg, pa.int64())], ["form", "pos", "neg"])

    sizes = {r.toxic: r.n for r in sample.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    n, base = sum(sizes.values()), sizes.get(1, 0) / max(1, sum(sizes.values()))
    if not 0 < base < 1:
        return {}
    pos, neg = F.col("pos"), F.col("neg")
    seen = pos + neg
    gain = pos * F.log(pos / (seen * base)) + F.when(neg > 0, neg * F.log(neg / (seen * (1 - base)))).otherwise(0.0)
    counts = sample.select("text", "toxic").mapInArrow(count, "form string, pos long, neg long").groupBy("form").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg"))
    # Of half a million forms, fewer than one passes by chance.
    kept = counts.where((pos >= 3) & (pos > 8 * base / (1 - base) * neg)).where(gain > 16.0)
    rows = kept.limit(MAX_FORMS + 1).collect()
    if len(rows) > MAX_FORMS:
        raise ValueError(f"over {MAX_FORMS} forms pass for a sample of {n} rows")
    return {r.form: math.log((r.pos + 0.5) / (sizes[1] + 1)) - math.log((r.neg + 0.5) / (sizes.get(0, 0) + 1)) for r in rows}


def logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float = 0.1) -> np.ndarray:
    """Newton steps with a small ridge toward DEFAULT; the first column is the bias, which is free of it."""
    prior, pull = np.array(DEFAULT), ridge * np.array([0.0, *[1.0] * (x.shape[1] - 1)])
    w = prior.copy()
    for _ in range(25):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        g = x.T @ (weight * (p - y)) + pull * (w - prior)
        h = (x * (weight * p * (1 - p))[:, None]).T @ x + np.diag(pull + 1e-9)
        step = np.linalg.solve(h, g)
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    return w


def train(docs: DataFrame, labels: DataFrame, bound: int = BOUND) -> dict:
    # The sample's ids, a few numbers each, go to the texts; the texts stay where they are.
    rows = docs.select("doc_id", "text").where(F.col("text").isNotNull()).join(F.broadcast(sampled_marks(labels, bound)), "doc_id")

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([sketch(t.as_py()) for t in b.column(1)], pa.list_(pa.int64()))], ["doc_id", "text", "toxic", "weight", "keys"])

    one = rows.select("doc_id", "text", "toxic", "weight").mapInArrow(keyed, "doc_id long, text string, toxic int, weight double, keys array<long>")
    one = one.groupBy("keys", "toxic").agg(F.min(F.struct("doc_id", "text", "weight")).alias("r")).select("r.doc_id", "r.text", "toxic", "r.weight", "keys")  # of equal sketches, the smallest id
    one = saved(one.withColumn("uid", F.monotonically_increasing_id()), "toxic-keys")
    known = [(r.uid, r.toxic, r["keys"]) for r in one.select("uid", "doc_id", "toxic", "keys").orderBy("doc_id", "keys").collect()]  # a few numbers a row of the bounded sample
    own = docs.sparkSession.createDataFrame(pa.table({"uid": pa.array(unlike(known), pa.int64())}))
    sample = saved(one.join(F.broadcast(own), "uid", "left_semi").select("doc_id", "text", "toxic", "weight"), "toxic-sample")
    forms = learned_forms(sample)
    model = {"forms": forms, "weights": DEFAULT}
    got = measured(sample.select("doc_id", F.lit(False).alias("held_out"), "text", "toxic"), forms).collect()  # a few numbers a row of the bounded sample
    if got and 0 < sum(r.toxic for r in got) < len(got):
        shares = {r.toxic: r.weight for r in sample.select("toxic", "weight").distinct().collect()}  # one weight a class
        x = np.array([[1.0, *np.log1p(r.sums)] for r in got])
        model["weights"] = tuple(logistic(x, np.array([float(r.toxic) for r in got]), np.array([shares[r.toxic] for r in got])))
    return model


def measured(rows: DataFrame, forms: dict[str, float]) -> DataFrame:
    shipped = rows.sparkSession.sparkContext.broadcast(checked(pickle.dumps((forms, composed())), "the grammar"))

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        learned, table = pickle.loads(shipped.value)
        lexicon = Lexicon(learned)
        for b in batches:
            got = [channels(t.as_py() or "", lexicon, table) for t in b.column(2)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(3), pa.array([g[0] for g in got], pa.list_(pa.float64())), pa.array([g[1] for g in got], pa.int32())], ["doc_id", "held_out", "toxic", "sums", "n_clauses"])

    return rows.select("doc_id", "held_out", "text", "toxic").mapInArrow(read, "doc_id long, held_out boolean, toxic int, sums array<double>, n_clauses int")


def score(docs: DataFrame, model: dict) -> DataFrame:
    """SCORED for every row."""
    held = F.coalesce(crc_of(F.col("doc_id")) % FOLDS == HELD, F.lit(False))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held.alias("held_out"), F.col("text").cast("string").alias("text"), F.lit(None).cast("int").alias("toxic"))
    bias, *weights = (float(w) for w in model["weights"])
    logit = sum((F.log1p(F.col("sums")[i]) * w for i, w in enumerate(weights)), F.lit(bias))
    p = 1 / (1 + F.exp(-logit))
    return measured(rows, model["forms"]).select("doc_id", "held_out", p.alias("score"), (p >= 0.5).cast("int").alias("predicted"), "n_clauses")


def judged(docs: DataFrame, labels: DataFrame) -> DataFrame:
    return score(docs, train(docs, labels))


def kept(docs: DataFrame, model: dict, bound: float = 0.5) -> DataFrame:
    """The rows of docs, with all their columns, that score below the bound."""
    shipped = docs.sparkSession.sparkContext.broadcast(checked(pickle.dumps((model, composed())), "the grammar"))
    at = docs.columns.index("text")

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, table = pickle.loads(shipped.value)
        lexicon, w = Lexicon(own["forms"]), np.array(own["weights"])
        for b in batches:
            logits = [w[0] + w[1:] @ np.log1p(channels(t.as_py() or "", lexicon, table)[0]) for t in b.column(at)]
            yield b.filter(pa.array([bool(1 / (1 + np.exp(-x)) < bound) for x in logits], pa.bool_()))

    return docs.mapInArrow(read, docs.schema)
