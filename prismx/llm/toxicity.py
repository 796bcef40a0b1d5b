"""Toxicity by a weighted finite-state pattern grammar.

Words become symbols (insult, threat, target, negation, report), and five transducers, composed
into one machine, rewrite the symbols of a clause: denied and reported insults and threats, those
aimed at someone, and plain ones. A document's score comes from the weights of what its matched
clauses hold, not from isolated words. Insult entries (words and word beginnings) and the weights
of the rewritten symbols are learned from labelled rows; a short list of seeds in four languages
holds where labels are missing.

Cases: null and empty texts match no clause and get the score of an empty match; texts are scored
whole; labels that are null, missing or repeated (the larger counts) train nothing twice; with no
usable labels the seeds and fixed weights score alone; repeated rows keep one row each.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import free_name, slices, staged, table, text_key

#: Most labelled rows that entries and weights are learned from (those of the smallest id hashes).
TRAINING_ROWS = 20_000
#: Most entries of the learned lexicon.
ENTRIES = 4096
#: Least labelled toxic texts with an entry, and least lower bound (at SIGMAS standard errors) of its log odds.
LEAST_SUPPORT = 3
LEAST_ODDS = 2.0
SIGMAS = 1.64
#: A beginning goes if a longer entry of it has this share of its toxic texts.
SAME = 0.8
BEGINNINGS = (3, 4, 5, 6, 7, 8)
#: Distinct words whose symbols a worker remembers.
MEMO_WORDS = 150_000

# Seeds of the grammar in English, German, French and Spanish.
INSULTS = "idiot idiots moron morons stupid loser losers scum trash worthless pathetic disgusting dumb dumbass fool bastard jerk creep vermin retard dummkopf trottel arschloch abschaum wertlos versager connard imbécile crétin abruti salaud ordure estúpido imbécil basura inútil cabrón gilipollas asqueroso".split()
THREATS = "kill hurt destroy beat strangle stab shoot burn töten umbringen vernichten schlagen tuer frapper détruire brûler matar golpear destruir quemar".split()
TARGETS = "you your yours youre u he him she her they them du dich dein deine ihr euch sie tu te toi vous il elle eux tú ti usted ustedes él ella ellos".split()
NEGATIONS = "not no never neither nor isnt arent wasnt dont doesnt nicht kein keine nie ne pas jamais aucun nunca ni jamás".split()
REPORTS = "said says say called calls wrote writes quoted quotes claimed sagte sagt nannte schrieb dit disait appelait écrit dijo dice llamó escribió".split()
SEED_WEIGHT = 2.0
_TOKEN = re.compile(r"[^\W_]+|[.;:!?\n\"“”«»]")
_BREAKS = frozenset(".;:!?\n\"“”«»")
_LOOKALIKE = str.maketrans("013457", "oieast")


# -- transducers --------------------------------------------------------------------------------------


class Transducer:
    """A letter-to-letter machine: ``arcs[(state, symbol)] = (state, symbol)``; other symbols pass, by ``decay``."""

    def __init__(self, arcs: dict[tuple[int, str], tuple[int, str]], decay: dict[int, int] | None = None):
        self.arcs, self.decay = arcs, decay or {}

    def step(self, state: int, symbol: str) -> tuple[int, str]:
        if (found := self.arcs.get((state, symbol))) is not None:
            return found
        return self.decay.get(state, state), symbol


class Composed(Transducer):
    """Machines one after the other as a single one; states are met as they are needed."""

    def __init__(self, machines: list[Transducer]):
        self.machines = machines
        self.start = (0,) * len(machines)
        self.known: dict[tuple[tuple, str], tuple[tuple, str]] = {}

    def step(self, state: tuple, symbol: str) -> tuple[tuple, str]:
        found = self.known.get((state, symbol))
        if found is None:
            states, out = [], symbol
            for machine, own in zip(self.machines, state, strict=True):
                own, out = machine.step(own, out)
                states.append(own)
            found = self.known[state, symbol] = (tuple(states), out)
        return found

    def rewrite(self, symbols: list[str]) -> str:
        state, out = self.start, []
        for s in symbols:
            state, s = self.step(state, s)
            out.append(s)
        return "".join(out)


def window(opens: str, rewrites: dict[str, str], length: int) -> Transducer:
    """After a symbol of ``opens``, the next ``length`` symbols are rewritten by ``rewrites``."""
    arcs = {(state, o): (length, o) for state in range(length + 1) for o in opens}
    arcs |= {(state, a): (state - 1, b) for state in range(1, length + 1) for a, b in rewrites.items()}
    return Transducer(arcs, {state: state - 1 for state in range(1, length + 1)})


def grammar() -> Composed:
    """Insult i, threat t, target y, negation n, report r; out of them denied d, reported p, aimed a and v.

    Negation looks three words ahead, reported speech to the end of a clause of twelve, a target
    five words; a threat followed by its target within three words makes the target ``v``.
    """
    insult = Transducer({(0, "i"): (0, "i")})
    negation = window("n", {"i": "d", "t": "d"}, 3)
    report = window("r", {"i": "p", "t": "p"}, 12)
    threat = window("t", {"y": "v"}, 3)
    target = window("yv", {"i": "a"}, 5)
    return Composed([insult, negation, report, threat, target])


OUTPUTS = "iadptv"


# -- the lexicon --------------------------------------------------------------------------------------


class Lexicon:
    """Symbol and weight of a word; learned entries are words and (with ``*``) beginnings."""

    def __init__(self, entries: dict[str, float]):
        self.entries = entries
        self.symbols = {w: ("t", SEED_WEIGHT) for w in THREATS} | {w: ("y", 0.0) for w in TARGETS} | {w: ("n", 0.0) for w in NEGATIONS} | {w: ("r", 0.0) for w in REPORTS}
        self.symbols |= {w: ("i", max(SEED_WEIGHT, entries.get(w, 0.0))) for w in INSULTS}
        self.memo = Memo(self)

    def look(self, word: str) -> tuple[str, float]:
        if word in _BREAKS:
            return "|", 0.0
        if not word.isalpha():
            word = word.translate(_LOOKALIKE)
        if (found := self.symbols.get(word)) is not None:
            return found
        weight = max([self.entries.get(word, 0.0), *(self.entries.get(word[:k] + "*", 0.0) for k in BEGINNINGS if len(word) >= k)])
        return ("i", weight) if weight > 0 else ("o", 0.0)


class Memo(dict):
    def __init__(self, lexicon: Lexicon):
        super().__init__()
        self.lexicon = lexicon

    def __missing__(self, word: str) -> tuple[str, float]:
        found = self[word] = self.lexicon.look(word)
        return found


N_FEATURES = 2 * len(OUTPUTS) + 3


def clause_features(text: str, lexicon: Lexicon, machine: Composed) -> np.ndarray:
    """What matched clauses hold: by output symbol the log count and the weight (dampened), the
    largest weight, the log number of matched clauses and their share of all clauses."""
    words = _TOKEN.findall(text.lower())
    found = list(map(lexicon.memo.__getitem__, words))
    x = np.zeros(N_FEATURES)
    hot = [k for k, (s, _) in enumerate(found) if s == "i" or s == "t"]
    if not hot:
        return x
    marks = "".join([s for s, _ in found])
    counts, weights, matched, top, done = Counter(), Counter(), 0, 0.0, -1
    for k in hot:
        if k <= done:
            continue
        a, b = marks.rfind("|", 0, k) + 1, marks.find("|", k)
        b = done = len(marks) if b < 0 else b
        matched += 1
        for symbol, (_, weight) in zip(machine.rewrite(list(marks[a:b])), found[a:b], strict=True):
            if symbol in OUTPUTS:
                counts[symbol] += 1
                weights[symbol] += weight or SEED_WEIGHT
                if symbol in "iav":
                    top = max(top, weight)
    for j, symbol in enumerate(OUTPUTS):
        x[2 * j] = math.log1p(counts[symbol])
        x[2 * j + 1] = math.log1p(weights[symbol])
    x[-3:] = top, math.log1p(matched), matched / (1 + marks.count("|"))
    return x


# -- learning -----------------------------------------------------------------------------------------


class Model:
    """Entries, and a logistic weighting of clause features."""

    def __init__(self, entries: dict[str, float], weights: np.ndarray, bias: float):
        self.entries, self.weights, self.bias = entries, weights, bias

    def score(self, x: np.ndarray) -> float:
        z = float(np.clip(x @ self.weights + self.bias, -30, 30))
        return 1 / (1 + math.exp(-z))


def unlearned() -> Model:
    """Weights to go by without labels: two plain insults or an aimed one are toxic."""
    w = np.zeros(N_FEATURES)
    for symbol, weight in {"i": 2.5, "a": 4.0, "d": -0.5, "p": 0.5, "t": 0.5, "v": 3.0}.items():
        w[2 * OUTPUTS.index(symbol)] = weight
    return Model({}, w, -3.0)


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 0.5, rounds: int = 30) -> tuple[np.ndarray, float]:
    """Ridge logistic regression by Newton steps; the bias isn't shrunk."""
    a = np.hstack([x, np.ones((len(x), 1))])
    w, keep = np.zeros(a.shape[1]), np.eye(a.shape[1]) * ridge
    keep[-1, -1] = 1e-6
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        step = np.linalg.solve((a * (p * (1 - p))[:, None]).T @ a + keep, a.T @ (p - y) + keep @ w)
        w -= step
        if np.abs(step).max() < 1e-6:
            break
    return w[:-1], float(w[-1])


def held_out(ident: str) -> F.Column:
    return F.crc32(F.col(ident).cast("string").cast("binary")) % 5 == 0


def learn(docs: DataFrame, labels: DataFrame, ident: str = "doc_id", text: str = "text", label: str = "toxic", rows: int = TRAINING_ROWS) -> Model:
    """A model of the labelled rows that aren't held out, ``rows`` of them at most.

    Equal texts count once. Two thirds of the texts give the entries, the rest the weights, so
    that these are fitted to entries seen from outside.
    """
    usable = labels.where(F.col(label).isNotNull() & F.col(ident).isNotNull() & ~held_out(ident))
    chosen = usable.groupBy(ident).agg(F.max(label).cast("int").alias("y")).orderBy(F.xxhash64(ident), ident).limit(rows)
    texts = docs.select(F.col(ident), F.col(text).alias("text")).where(F.col("text").isNotNull())
    train = texts.join(F.broadcast(chosen), ident).withColumn("key", text_key("text"))
    train = staged(train.groupBy("key").agg(F.max("y").alias("y"), F.first("text").alias("text")).select("text", "y", (F.pmod(F.xxhash64("key"), F.lit(3)) == 0).alias("late")), "training")
    sums = {r.y: r.n for r in train.where(~F.col("late")).groupBy("y").agg(F.count("*").alias("n")).collect()}
    if not sums.get(0) or not sums.get(1):
        return unlearned()

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = (Counter(), Counter())
        for batch in slices(batches, 256):
            for t, y in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                words = {w for w in _TOKEN.findall(t.lower()) if len(w) > 1}
                seen[y > 0].update(words | {w[:k] + "*" for w in words for k in BEGINNINGS if len(w) >= k})
            if len(seen[0]) + len(seen[1]) > 2 * MEMO_WORDS:
                yield told(seen)
                seen = (Counter(), Counter())
        yield told(seen)

    def told(seen: tuple[Counter, Counter]) -> pa.RecordBatch:
        names = list(seen[0].keys() | seen[1].keys())
        return pa.record_batch({"entry": pa.array(names, pa.string()), "clean": pa.array([seen[0][n] for n in names], pa.int64()), "toxic": pa.array([seen[1][n] for n in names], pa.int64())})

    counted = train.where(~F.col("late")).select("text", "y").mapInArrow(count, "entry string, clean long, toxic long").groupBy("entry").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))
    odds = F.log((F.col("toxic") + 0.5) / (sums[1] + 1)) - F.log((F.col("clean") + 0.5) / (sums[0] + 1)) - SIGMAS * F.sqrt(1 / (F.col("toxic") + 0.5) + 1 / (F.col("clean") + 0.5))
    best = counted.where(F.col("toxic") >= LEAST_SUPPORT).select("entry", "toxic", odds.alias("odds")).where(F.col("odds") >= LEAST_ODDS).orderBy(F.desc("odds"), "entry").limit(ENTRIES)
    entries = specific({r.entry: (r.odds, r.toxic) for r in best.collect()})
    fitted = train.where(F.col("late")).mapInArrow(_feature_rows(entries), "y int, x array<double>").collect()  # a few numbers for each of ``rows`` texts at most
    y = np.array([r.y for r in fitted], np.float64)
    if not len(y) or y.min() == y.max():
        base = unlearned()
        return Model(entries, base.weights, base.bias)
    weights, bias = logistic(np.array([r.x for r in fitted]), y)
    return Model(entries, weights, bias)


def specific(found: dict[str, tuple[float, int]]) -> dict[str, float]:
    """Entries without the beginnings that stand for little more than one longer entry."""
    most: dict[str, int] = {}
    for entry, (_, toxic) in found.items():
        stem = entry.rstrip("*")
        for k in BEGINNINGS:
            if k < len(stem) or (k == len(stem) and not entry.endswith("*")):
                most[stem[:k] + "*"] = max(most.get(stem[:k] + "*", 0), toxic)
    return {entry: odds for entry, (odds, toxic) in found.items() if most.get(entry, 0) < SAME * toxic}


def _feature_rows(entries: dict[str, float]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon, machine = Lexicon(entries), grammar()
        for batch in slices(batches, 256):
            x = [clause_features(t, lexicon, machine).tolist() for t in batch.column(0).to_pylist()]
            yield pa.record_batch({"y": batch.column(1).cast(pa.int32()), "x": pa.array(x, pa.list_(pa.float64()))})

    return run


def score(docs: DataFrame, model: Model, text: str = "text") -> tuple[DataFrame, str]:
    """``docs`` with a score from 0 to 1 for each whole text, and the name of that column."""
    name, spot = free_name(docs.columns, "score"), docs.columns.index(text)
    schema = docs.withColumn(name, F.lit(0.0)).schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon, machine = Lexicon(model.entries), grammar()
        for batch in slices(batches, 256):
            if len(lexicon.memo) > MEMO_WORDS:
                lexicon.memo.clear()
            scores = [model.score(clause_features(t or "", lexicon, machine)) for t in batch.column(spot).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(scores, pa.float64())], names=[*batch.schema.names, name])

    return docs.mapInArrow(run, schema), name


def drop_toxic(docs: DataFrame, model: Model, text: str = "text", bound: float = 0.5) -> DataFrame:
    """``docs`` that score below ``bound``."""
    scored, name = score(docs, model, text)
    return scored.where(F.col(name) < bound).select(*docs.columns)


# -- registered query ---------------------------------------------------------------------------------


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The toxicity of all documents, by what the labels teach outside the held-out fold."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = learn(docs, table(spark, sf_dir, "labels"))
    scored, name = score(docs, model)
    value = F.col(name)
    return scored.select("doc_id", F.coalesce(held_out("doc_id"), F.lit(False)).alias("held_out"), value.alias("score"), (value >= 0.5).cast("int").alias("predicted"))


QUERIES = {"op3_toxicity": op3_toxicity}
