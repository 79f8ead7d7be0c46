"""Toxicity by a weighted finite-state grammar over clauses.

A lexicon turns words into symbols. Five kinds of transducers write on them: insults and threats become events, and
events are marked as aimed at a target, negated or reported. Each mark can come from the left or from the right of its
event, so it has a transducer that reads the clause forwards and one that reads it backwards. The forward ones are
composed into one machine, the backward ones into another. Each arc that writes or marks an event carries a weight; a
clause's weight is the sum along its path through both machines. A clause is toxic with the probability that the
logistic function gives its weight, and a document if any of its clauses is, so that its score is
1 - (1 - base) * product of (1 - probability) over its matched clauses. Arc weights and base are learned from labelled
rows outside the held-out third by maximum likelihood of that score.

Defined cases: a null or empty text has no clause and scores the base, as any text without a match; rows with a null
doc_id are not held out; repeated rows are scored alike; labels that repeat a doc_id count once, as toxic if any is;
null labels are ignored; without labels the hand-set weights hold; an empty table gives an empty result; other
columns are ignored.
"""

from __future__ import annotations

import json
import re
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplesieve.llm.common import checkpointed

#: The hand-written lexicon.
INSULTS = "idiot moron loser pathetic worthless scum clown trash disgusting stupid imbecile cretin dimwit dumbass asshole bastard filth vermin parasite retard degenerate subhuman dumm trottel arschloch abschaum idiota imbécil estúpido basura crétin connard ordure abruti".split()
THREATS = "kill murder hurt strangle stab shoot destroy lynch töte umbringen tuer frapper matar golpear".split()
TARGETS = "you your yours yourself u ur they them their he him she her people du dich dir ihr euch sie tu te toi vous ils elles tú te usted ustedes ellos".split()
NEGATIONS = "not no never none nobody isn't aren't wasn't don't doesn't nicht kein keine nie pas jamais aucun non nunca jamás ningún".split()
#: Words that make a threat of a verb: "will", "going to"; and the two halves of "piece of ...".
MODALS = "will gonna going shall must should i'll we'll werde werden vais allons voy vamos".split()
HEADS, LINKS = "piece load bunch waste stück tas pedazo".split(), "of de du d'un von".split()
REPORTS = "said says say wrote writes called calls quoted quote reported claimed according sagte sagt schrieb nannte dit écrit appelé selon dijo escribió llamó según".split()

WORDS = re.compile(r"[^\W\d_]+(?:'[^\W\d_]+)?")
CLAUSES = re.compile(r"[.!?;:\n]+")
ALPHABET = ("insult", "learned", "threat", "target", "negation", "report", "modal", "head", "link", "word")
MARKS = ("aimed", "negated", "reported")
#: What events look like between transducers: their kind, then their marks in order.
EVENTS = tuple("_".join((kind, *(m for k, m in enumerate(MARKS) if bits >> k & 1))) for kind in ("insult", "threat") for bits in range(8))
#: Weights of arcs before any label is seen, in logits; "clause" is added once for each clause, "base" stands alone.
PRIOR = {
    "insult": 1.5, "insult_learned": 1.0, "insult_run": 0.8, "insult_phrase": 1.0, "insult_aimed": 1.5, "insult_negated": -2.0, "insult_reported": -1.5,
    "threat": 0.2, "threat_modal": 1.0, "threat_aimed": 1.8, "threat_negated": -1.5, "threat_reported": -1.5, "clause": -1.2, "base": -4.0,
}
NAMES = tuple(PRIOR)


@dataclass
class Transducer:
    """A deterministic weighted transducer. arcs: (state, input) -> (state, output, names of its weights); an input
    without an arc loops on its state and is copied at no weight. backward: it reads from the end."""

    start: object
    arcs: dict = field(default_factory=dict)
    backward: bool = False

    def step(self, state, symbol):
        return self.arcs.get((state, symbol), (state, symbol, ()))

    def run(self, symbols) -> tuple[list[str], list[str]]:
        """What is written, in the order of the text, and the names of the weights on the path."""
        state, out, names = self.start, [], []
        for s in reversed(symbols) if self.backward else symbols:
            state, o, w = self.step(state, s)
            out.append(o)
            names += w
        return out[::-1] if self.backward else out, names


def compose(first: Transducer, second: Transducer, alphabet) -> Transducer:
    """The machine that feeds what first writes to second, both reading the same way; only reachable pairs of states
    are built."""
    if first.backward != second.backward:
        raise ValueError("machines that read in different directions have no sequential composition")
    start = (first.start, second.start)
    made, todo, seen = Transducer(start, backward=first.backward), [start], {start}
    while todo:
        pair = todo.pop()
        for symbol in alphabet:
            a, middle, wa = first.step(pair[0], symbol)
            b, out, wb = second.step(pair[1], middle)
            made.arcs[pair, symbol] = ((a, b), out, wa + wb)
            if (a, b) not in seen:
                seen.add((a, b))
                todo.append((a, b))
    return made


def insults() -> Transducer:
    """Insults become events; "piece of" before one and an insult right before it have weights of their own."""
    t = Transducer("none")
    for state in ("none", "head", "phrase", "run"):
        for symbol in ALPHABET:
            t.arcs[state, symbol] = ("none", symbol, ())
        more = {"phrase": ("insult_phrase",), "run": ("insult_run",)}.get(state, ())
        t.arcs[state, "insult"] = ("run", "insult", ("insult", *more))
        t.arcs[state, "learned"] = ("run", "insult", ("insult_learned", *more))
        t.arcs[state, "head"] = ("head", "word", ())
    t.arcs["head", "link"] = ("phrase", "word", ())
    return t


def threats(reach: int = 3) -> Transducer:
    """Verbs of violence become events, with a weight more within `reach` words after a modal."""
    t = Transducer(0)
    for left in range(reach + 1):
        for symbol in (*ALPHABET, "insult"):
            t.arcs[left, symbol] = (max(0, left - 1), symbol, ())
        t.arcs[left, "threat"] = (max(0, left - 1), "threat", ("threat", *(("threat_modal",) if left else ())))
        t.arcs[left, "modal"] = (reach, "word", ())
    return t


def _marked(event: str, mark: str) -> str:
    kind, *marks = event.split("_")
    return "_".join((kind, *(m for m in MARKS if m in marks or m == mark)))


def marks(mark: str, cue: str, reach: int | None, backward: bool) -> Transducer:
    """Events within `reach` words behind a cue, seen in reading direction, are marked (None: to the clause's end).
    The arc that sets a mark has its weight; an event that has the mark already passes."""
    top = 1 if reach is None else reach
    t = Transducer(0, backward=backward)
    for left in range(top + 1):
        after = left if reach is None else max(0, left - 1)
        for symbol in ALPHABET:
            t.arcs[left, symbol] = (after, symbol, ())
        for event in EVENTS:
            new = bool(left) and mark not in event.split("_")
            t.arcs[left, event] = (after, _marked(event, mark) if new else event, (f"{event.split('_')[0]}_{mark}",) if new else ())
        t.arcs[left, cue] = (top, cue, ())
    return t


def parts() -> tuple[list[Transducer], list[Transducer]]:
    """The transducers in order: those that read forwards, then those that read backwards."""
    forward = [insults(), threats(), marks("negated", "negation", 3, False), marks("reported", "report", None, False), marks("aimed", "target", 4, False)]
    return forward, [marks("negated", "negation", 2, True), marks("reported", "report", None, True), marks("aimed", "target", 4, True)]


def grammar() -> tuple[Transducer, Transducer]:
    """The composed machines: forwards over ALPHABET, then backwards over what that writes."""
    forward, backward = parts()
    return reduce(lambda x, y: compose(x, y, ALPHABET), forward), reduce(lambda x, y: compose(x, y, (*ALPHABET, *EVENTS)), backward)


class Scanner:
    """Clauses of a text under a lexicon of insult stems (prefixes of words), learned stems and the other word lists."""

    def __init__(self, stems, learned=()):
        import ahocorasick

        self.forward, self.backward = grammar()
        self.stems, self.learned = tuple(sorted(stems)), tuple(sorted(learned))
        lists = {"modal": MODALS, "head": HEADS, "link": LINKS, "target": TARGETS, "negation": NEGATIONS, "report": REPORTS, "threat": THREATS}
        self.classes = {w: name for name, words in lists.items() for w in words}
        self.finder = ahocorasick.Automaton()
        for w in {*self.stems, *self.learned, *THREATS}:
            self.finder.add_word(w, w)
        self.finder.make_automaton()

    def class_of(self, word: str) -> str:
        return "insult" if word.startswith(self.stems) else self.classes.get(word) or ("learned" if word.startswith(self.learned) else "word")

    def path(self, words: list[str]) -> tuple[list[str], list[str]]:
        """Events of a clause, and the names of the weights on its path through both machines."""
        middle, names = self.forward.run([self.class_of(w) for w in words])
        out, more = self.backward.run(middle)
        return [e for e in out if e in EVENTS], names + more

    def clauses(self, text: str | None) -> list[tuple[list[str], list[str], int, int]]:
        """(events, names of weights, start, end) of each clause that holds an insult or threat."""
        low = (text or "").lower()
        at = [end - len(w) + 1 for end, w in self.finder.iter(low)]
        at = sorted(k for k in at if not (k and low[k - 1].isalpha()))
        if not at:
            return []
        out, k, start = [], 0, 0
        bounds = [m.start() for m in CLAUSES.finditer(low)] + [len(low)]
        for end in bounds:
            while k < len(at) and at[k] < start:
                k += 1
            if k < len(at) and at[k] < end:
                events, names = self.path(WORDS.findall(low, start, end))
                if events:
                    out.append((events, names, start, end))
            start = end
        return out


@dataclass
class Model:
    stems: list[str]
    learned: list[str]
    weights: dict[str, float]

    def clause_weight(self, names: list[str]) -> float:
        """The weight of a clause's path, in logits."""
        return self.weights["clause"] + sum(self.weights[n] for n in names)

    def score(self, clauses: list[list[str]]) -> float:
        """Of a document, given the names of weights of each matched clause."""
        quiet = _softplus(self.weights["base"]) + sum(_softplus(self.clause_weight(names)) for names in clauses)
        return float(-np.expm1(-quiet))

    def to_json(self) -> str:
        return json.dumps({"stems": self.stems, "learned": self.learned, "weights": self.weights})


def _softplus(x):
    """Minus the logarithm of 1 - logistic(x)."""
    return np.logaddexp(0, x)


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def fit_weights(clauses: np.ndarray, document: np.ndarray, toxic: np.ndarray, times: np.ndarray, pull: float = 0.5, steps: int = 400, rate: float = 0.05) -> dict[str, float]:
    """Arc weights of the greatest likelihood of document scores, pulled towards the hand-set ones, by Adam. clauses:
    counts of each weight's name (its base column 0, its clause column 1); document: each clause's document; toxic and
    times: how many documents are alike in clauses, and how many of these are toxic."""
    prior = np.array([PRIOR[n] for n in NAMES])
    base = NAMES.index("base")
    w, m, v = prior.copy(), np.zeros_like(prior), np.zeros_like(prior)
    total = max(1.0, times.sum())
    for step in range(1, steps + 1):
        s = clauses @ w
        quiet = _softplus(w[base]) + np.bincount(document, _softplus(s), len(times))
        # Of the negative log likelihood by the logarithm of a document's chance to be quiet.
        slope = (times - toxic) - toxic / np.expm1(np.maximum(quiet, 1e-9))
        grad = clauses.T @ (slope[document] / (1 + np.exp(-s))) + pull * (w - prior)
        grad[base] += slope.sum() / (1 + np.exp(-w[base]))
        grad /= total
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad * grad
        w = w - rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-9)
    return dict(zip(NAMES, w.tolist()))


def learned_stems(sample: DataFrame, positives: int, most: int = 2000) -> list[str]:
    """Word beginnings of 4 to 8 letters that hardly occur in texts without the label and in at least 1 % of those with
    it; of those, the `most` that occur in the most such texts (a bound of the model's size, as the sample's is)."""
    words = F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit(r"(?<!\p{L})\p{L}{4,}"), F.lit(0)))
    starts = F.flatten(F.transform(words, lambda w: F.transform(F.sequence(F.lit(4), F.least(F.lit(8), F.length(w))), lambda n: F.substring(w, F.lit(1), n))))
    counts = sample.select("toxic", F.explode(F.array_distinct(starts)).alias("stem")).groupBy("stem").agg(F.sum("toxic").alias("pos"), F.count("*").alias("n"))
    good = counts.filter((F.col("pos") >= max(5, positives // 100)) & (F.col("pos") >= 0.9 * F.col("n")))
    found = [r["stem"] for r in good.orderBy(F.desc("pos"), "stem").limit(most).collect()]
    kept: list[str] = []
    for stem in sorted(found, key=len):
        if not stem.startswith(tuple(kept) or ("\0",)):
            kept.append(stem)
    return kept


def fit(docs: DataFrame, labels: DataFrame, max_labelled: int = 12_000) -> Model:
    """Learns from at most max_labelled labelled rows outside the held-out third, chosen by a hash of doc_id."""
    rows = labels.filter(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    rows = rows.groupBy("doc_id").agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    chosen = rows.orderBy(F.xxhash64(F.col("doc_id").cast("long")), "doc_id").limit(max_labelled)
    sample = checkpointed(docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("text", "toxic"))
    positives = sample.agg(F.sum("toxic")).first()[0] or 0
    learned = [w for w in learned_stems(sample, positives) if not w.startswith(tuple(INSULTS)) and w not in {*THREATS, *TARGETS, *NEGATIONS, *REPORTS, *MODALS, *HEADS}]

    def run(batches):
        scanner = Scanner(INSULTS, learned)
        for batch in batches:
            paths = [["\t".join(names) for _, names, _, _ in scanner.clauses(t)] for t in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array([sorted(p) for p in paths], pa.list_(pa.string())), batch.column(1)], ["paths", "toxic"])

    # At most one row for each sampled document.
    seen = sample.mapInArrow(run, "paths array<string>, toxic int").groupBy("paths").agg(F.count("*").alias("n"), F.sum("toxic").alias("pos")).collect()
    if not seen:
        return Model(INSULTS, learned, dict(PRIOR))
    seen = sorted(seen, key=lambda r: r["paths"])
    place = {n: k for k, n in enumerate(NAMES)}
    rows, document = [], []
    for d, r in enumerate(seen):
        for path in r["paths"]:
            counts = [0.0] * len(NAMES)
            counts[place["clause"]] = 1.0
            for name in path.split("\t"):
                counts[place[name]] += 1.0
            rows.append(counts)
            document.append(d)
    x = np.array(rows).reshape(-1, len(NAMES))
    return Model(INSULTS, learned, fit_weights(x, np.array(document, int), np.array([float(r["pos"]) for r in seen]), np.array([float(r["n"]) for r in seen])))


def score(docs: DataFrame, model: Model, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns in keep, score, clauses: the number of clauses in which the grammar matched, and strongest: the
    largest clause weight (null without a match)."""
    schema = docs.select(*keep).schema.add("score", "double").add("clauses", "long").add("strongest", "double")

    def run(batches):
        scanner = Scanner(model.stems, model.learned)
        for batch in batches:
            scores, clauses, strongest = [], [], []
            for text in batch.column(len(keep)).to_pylist():
                paths = [names for _, names, _, _ in scanner.clauses(text)]
                scores.append(model.score(paths))
                clauses.append(len(paths))
                strongest.append(max(map(model.clause_weight, paths), default=None))
            made = [pa.array(scores, pa.float64()), pa.array(clauses, pa.int64()), pa.array(strongest, pa.float64())]
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], *made], [*keep, "score", "clauses", "strongest"])

    return docs.select(*keep, F.col("text").cast("string").alias("_scored")).mapInArrow(run, schema)


def digest(docs: DataFrame, labels: DataFrame, cutoff: float = 0.7) -> DataFrame:
    scored = score(docs, fit(docs, labels))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= cutoff).cast("int").alias("predicted"), "clauses", "strongest")


def drop_toxic(docs: DataFrame, labels: DataFrame, cutoff: float = 0.7) -> DataFrame:
    """docs, all columns, without the rows that score at least the cutoff."""
    # Columns travel under names that clash with none of the scorer's.
    aside = {c: f"_c{k}" for k, c in enumerate(docs.columns)}
    renamed = docs.select(*[F.col(c).alias(n) for c, n in aside.items()], F.col("text"))
    kept = score(renamed, fit(docs, labels), tuple(aside.values())).filter(F.col("score") < cutoff)
    return kept.select(*[F.col(n).alias(c) for c, n in aside.items()])
