"""Toxicity by a weighted finite-state grammar over clauses: five transducers over word tags, composed into one machine."""

from __future__ import annotations

import math
import re
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, held_out, slices, spread

#: Labelled ids that the grammar is learned from, at most (about; drawn by a hash of the id): as many of label 1, and twice as many of label 0.
FIT_ROWS = 6_000
SHORTEST, LONGEST = 4, 10
#: A mark is taken up if chance would favour it so with probability exp(-UNLIKELY), and this share of its documents is of label 1.
UNLIKELY, PUREST = 16.0, 0.7

# Closed word classes of English, French, German and Spanish.
YOU = "you your yours yourself u tu te toi ton ta tes vous votre vos du dich dir dein deine deinen euch eure usted ustedes ti tus"
THEY = "he she they them him his her hers their il elle ils elles leur leurs er ihn ihm él ella ellos ellas"
EITHER = "sie ihr ihnen su sus"  # the second or the third person
NOT = "not no never nor without isn't aren't wasn't don't doesn't didn't can't won't pas non jamais ni sans nicht kein keine keinen nie niemals ohne nunca jamás sin tampoco"
SAID = "said says say told wrote claimed called quoted dit disait écrit déclaré affirmé sagte sagt schrieb behauptete nannte dijo dice escribió llamó afirmó"
WILL = "will gonna shall going want i'll we'll vais allons veux werde werden will voy vamos quiero"
HARM = "kill hurt beat stab shoot strangle destroy murder tuer frapper battre massacrer égorger töten umbringen schlagen erschießen verprügeln matar golpear pegar apuñalar"
VOW = "tuerai frapperai mataré pegaré golpearé"  # verbs of harm that hold their intent
TAGS: dict[str, str] = {w: tag for tag, ws in (("you", YOU), ("they", THEY), ("either", EITHER), ("not", NOT), ("said", SAID), ("harm", HARM), ("vow", VOW), ("will", WILL)) for w in ws.split()}

_WORD = re.compile(r"[^\W\d_]+(?:'[^\W\d_]+)?")
_CLAUSE = re.compile(r"[.!?;:\n]+")

#: What an arc may add to a path's weight: the word's own weight, and the grammar's parameters with the values that they have without evidence.
LEXICAL = "word"
PRIOR = {"again": 0.2, "aimed": 0.4, "third": 0.1, "threat": 3.0, "denied": -1.2, "told": -0.8}
#: Signs that learning keeps.
SIGNS = {"again": 1, "aimed": 1, "third": 1, "threat": 1, "denied": -1, "told": -1}

Arc = tuple[str, str, tuple[str, ...]]  # next state, output, what is added


@dataclass(frozen=True)
class Transducer:
    """A finite-state transducer that reads and writes a symbol at a time. arcs: by state and input; `*` stands for any input that the
    state has no arc for, and as an output for the input itself. Several arcs for one input are alternatives. All states may end."""

    arcs: dict[tuple[str, str], tuple[Arc, ...]]
    start: str = "0"

    def step(self, state: str, symbol: str) -> tuple[Arc, ...]:
        found = self.arcs.get((state, symbol)) or self.arcs.get((state, "*")) or ((state, "*", ()),)
        return tuple((to, symbol if out == "*" else out, adds) for to, out, adds in found)

    def paths(self, symbols: list[str]) -> list[tuple[list[str], list[tuple[str, ...]]]]:
        """Every path's outputs and what each of its arcs adds."""
        found: list[tuple[str, list[str], list[tuple[str, ...]]]] = [(self.start, [], [])]
        for x in symbols:
            found = [(to, [*out, y], [*adds, more]) for state, out, adds in found for to, y, more in self.step(state, x)]
        return [(out, adds) for _, out, adds in found]


def compose(first: Transducer, then: Transducer, alphabet: Iterable[str]) -> Transducer:
    """The machine that does what `first` and then `then` do: its states are pairs, its arcs those of `first` whose output an arc of
    `then` reads, and their weights add up. Only pairs that the alphabet's symbols reach are made."""
    alphabet = list(alphabet)
    name = lambda a, b: f"{a}.{b}"
    arcs: dict[tuple[str, str], tuple[Arc, ...]] = {}
    todo, done = [(first.start, then.start)], set()
    while todo:
        a, b = todo.pop()
        if (a, b) in done:
            continue
        done.add((a, b))
        for x in alphabet:
            both = [(to, over, z, adds + more) for to, y, adds in first.step(a, x) for over, z, more in then.step(b, y)]
            arcs[name(a, b), x] = tuple((name(to, over), z, adds) for to, over, z, adds in both)
            todo += [(to, over) for to, over, _, _ in both]
    return Transducer(arcs, name(first.start, then.start))


def _machine(rows: list[tuple[str, str, str, str, tuple[str, ...]]]) -> Transducer:
    arcs: dict[tuple[str, str], tuple[Arc, ...]] = {}
    for state, symbol, to, out, adds in rows:
        arcs[state, symbol] = (*arcs.get((state, symbol), ()), (to, out, adds))
    return Transducer(arcs)


#: Insults bring their word's weight; one right after another counts for more. Pronouns that may be of the second or third person are read
#: both ways.
INSULT = _machine([
    ("0", "insult", "after", "insult", (LEXICAL,)), ("after", "insult", "after", "insult", (LEXICAL, "again")), ("after", "*", "0", "*", ()),
    *[(s, "either", "0", out, ()) for s in ("0", "after") for out in ("you", "they")],
])
#: A threat is an intent, a verb of harm and its target, the last two in either order; a vow holds the intent itself.
THREAT = _machine([
    ("0", "will", "will", "*", ()), ("will", "harm", "harm", "*", ()), ("0", "vow", "harm", "*", ()), ("will", "vow", "harm", "*", ()),
    *[("harm", t, "0", "threat", ("threat",)) for t in ("you", "they")], ("harm", "will", "will", "*", ()),
    *[("will", t, "whom", "*", ()) for t in ("you", "they")], ("whom", "harm", "0", "threat", ("threat",)), ("whom", "vow", "0", "threat", ("threat",)), ("whom", "will", "will", "*", ()),
    *[("0", t, "named", "*", ()) for t in ("you", "they")], ("named", "vow", "0", "threat", ("threat",)), ("named", "will", "will", "*", ()), ("named", "harm", "0", "*", ()),
])
#: An insult counts for more in a clause that names its target, before or after it; most in one that speaks to it.
TARGET = _machine([
    ("0", "you", "you", "*", ()), ("0", "they", "they", "*", ()), ("they", "you", "you", "*", ()),
    ("0", "insult", "open", "*", ()), ("open", "you", "you", "*", ("aimed",)), ("open", "they", "they", "*", ("third",)),
    ("you", "insult", "you", "*", ("aimed",)), ("they", "insult", "they", "*", ("third",)),
])
#: A negation holds for the next insult or threat of its clause; another takes it back.
NEGATION = _machine([
    ("0", "not", "not", "*", ()), ("not", "not", "0", "*", ()), ("not", "insult", "0", "denied", ("denied",)), ("not", "threat", "0", "denied", ("denied",)),
])
#: Speech that is reported weighs less, to the end of its clause.
REPORT = _machine([("0", "said", "said", "*", ()), *[("said", e, "said", "*", ("told",)) for e in ("insult", "threat")], ("said", "denied", "said", "*", ())])
STEPS = (INSULT, THREAT, TARGET, NEGATION, REPORT)
ALPHABET = ("insult", "harm", "vow", "will", "you", "they", "either", "not", "said", "other")
MACHINE = reduce(lambda a, b: compose(a, b, ALPHABET), STEPS)
EVENTS = frozenset(("insult", "threat", "denied"))


def best_path(machine: Transducer, tags: list[str], weights: list[float], values: dict[str, float]) -> tuple[float, dict[str, int]]:
    """The greatest weight of a path, and how often its arcs add each parameter; ties go to the path whose state comes first by name."""
    found: dict[str, tuple[float, tuple[str, ...]]] = {machine.start: (0.0, ())}
    for tag, own in zip(tags, weights, strict=True):
        new: dict[str, tuple[float, tuple[str, ...]]] = {}
        for state in sorted(found):
            total, adds = found[state]
            for to, _, more in machine.step(state, tag):
                w = total + sum(own if p == LEXICAL else values[p] for p in more)
                if to not in new or w > new[to][0]:
                    new[to] = (w, adds + more)
        found = new
    total, adds = max((found[s] for s in sorted(found)), key=lambda x: x[0])
    return total, {p: adds.count(p) for p in set(adds)}


#: Start, end, weight, parameters and insults of a clause.
Clause = tuple[int, int, float, dict[str, int], set[str]]


@dataclass(frozen=True)
class Grammar:
    """Word beginnings and whole words with weights, parameters of the composed machine, and what a document's clauses add up to."""

    stems: dict[str, float]  # of word beginnings
    words: dict[str, float]  # of whole words
    values: dict[str, float] = field(default_factory=lambda: dict(PRIOR))
    coefficients: tuple[float, ...] = (-3.0, 1.0, 1.0, 0.25, 0.5)
    _made: dict = field(default_factory=dict, compare=False, repr=False)

    def _finder(self) -> re.Pattern:
        if "finder" not in self._made:
            whole = sorted({*self.words, *HARM.split(), *VOW.split()})
            parts = [re.escape(s) for s in sorted(self.stems, key=len, reverse=True)] + [re.escape(w) + r"(?![^\W\d_])" for w in whole]
            self._made["finder"] = re.compile(r"(?<![^\W\d_])(?:" + "|".join(parts) + ")")
        return self._made["finder"]

    def insult(self, word: str) -> float:
        if word in self.words:
            return self.words[word]
        return next((self.stems[word[:n]] for n in range(SHORTEST, min(LONGEST, len(word)) + 1) if word[:n] in self.stems), 0.0)

    def tagged(self, words: list[str]) -> tuple[list[str], list[float]]:
        own = [self.insult(w) for w in words]
        return ["insult" if x else TAGS.get(w, "other") for w, x in zip(words, own, strict=True)], own

    def clause(self, words: list[str]) -> tuple[float, dict[str, int], set[str]]:
        """Weight of one clause, 0 at least, the parameters in it, and its insults."""
        tags, own = self.tagged(words)
        weight, adds = best_path(MACHINE, tags, own, self.values)
        return max(0.0, weight), adds, {w for w, x in zip(words, own, strict=True) if x}

    def clauses(self, text: str) -> list[Clause]:
        """Each clause that holds an insult or threat; the others are never split into words."""
        low, finder = text.lower(), self._finder()
        out: list[Clause] = []
        end, m = 0, finder.search(low)
        while m:
            start = end
            for mark in _CLAUSE.finditer(low, end, m.start()):
                start = mark.end()
            stop = _CLAUSE.search(low, m.end())
            end = stop.start() if stop else len(low)
            weight, adds, insults = self.clause(_WORD.findall(low, start, end))
            if adds:
                out.append((start, end, weight, adds, insults))
            m = finder.search(low, end)
        return out

    def score(self, clauses: list[Clause]) -> float:
        z = sum(a * b for a, b in zip(self.coefficients, measures(clauses), strict=True))
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, z))))


def measures(clauses: list[Clause]) -> list[float]:
    """What a document's score rests on: its heaviest clause, all of their weights, how many weigh anything, and how many different insults
    these hold."""
    weights = [c[2] for c in clauses]
    insults = set().union(*(c[4] for c in clauses if c[2] > 0))
    return [1.0, max(weights, default=0.0), math.log1p(sum(weights)), math.log1p(sum(w > 0 for w in weights)), math.log1p(len(insults))]


def _sample(docs: DataFrame, labels: DataFrame, label: str, fit_rows: int, scratch: Scratch) -> DataFrame:
    """text, y and share (of its kind that was drawn) of labelled documents that are not held out, one for each id and one for each family.

    The texts of one id count as one, the least. Families are documents with the same least hash of five words: near copies mostly, of
    which only one is evidence."""
    named = labels.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col(label).cast("int").alias("y"))
    named = named.filter(F.col("doc_id").isNotNull() & F.col("y").isin(0, 1) & ~held_out("doc_id")).groupBy("doc_id").agg(F.max("y").alias("y"))
    counts = {r["y"]: r["count"] for r in named.groupBy("y").count().collect()}
    share = F.lit(0.0)
    for y, n in counts.items():
        share = F.when(F.col("y") == y, min(1.0, fit_rows * (2 - y) / n)).otherwise(share)
    drawn = named.withColumn("share", share).filter(F.pmod(F.xxhash64("doc_id", F.lit(41)), F.lit(1 << 30)) < F.col("share") * (1 << 30))
    # about 3 * fit_rows ids, whatever the size of the tables: small enough to broadcast
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(drawn), "doc_id")
    rows = scratch.save(rows.groupBy("doc_id").agg(F.min("text").alias("text"), F.max("y").alias("y"), F.max("share").alias("share")), "drawn")

    @F.pandas_udf("bigint")
    def family(texts):
        import xxhash

        def least(t: str) -> int:
            words = _WORD.findall(t.lower())
            runs = (" ".join(words[i : i + 5]) for i in range(max(1, len(words) - 4)))
            return min(xxhash.xxh3_64_intdigest(r) for r in runs) >> 1

        return texts.map(least)

    rows = spread(rows).withColumn("family", family("text"))
    rows = rows.groupBy("family", "y").agg(F.min(F.struct("doc_id", "text", "share")).alias("one")).select("one.text", "y", "one.share")
    return scratch.save(rows, "sample")


def _marks(words: set[str]) -> set[str]:
    """Whole words; beginnings (`x*`); and beginnings that several different words share (`x**`)."""
    out, seen = set(words), set()
    for w in words:
        for k in range(SHORTEST, min(LONGEST, len(w)) + 1):
            x = w[:k] + "*"
            out.add(x + "*" if x in seen else x)
            seen.add(x)
    return out | seen


def learn(docs: DataFrame, labels: DataFrame, label: str = "toxic", fit_rows: int = FIT_ROWS) -> Grammar:
    """The grammar's words and weights, from labels (doc_id, label) of docs that are not held out.

    A word, a word beginning, or a beginning that a document has in several words is taken up where documents that hold it are mostly of
    label 1 and too many of them for chance; its weight is half the logarithm of the odds of the word or beginning itself, in [0.25, 3]. Then
    the parameters of the machine are fitted on what the clauses' best paths add, drawn to their prior values and kept to their signs; last,
    the clauses' weights become a probability. Counts are summed over the partitions, and only marks that may be taken up reach the driver."""
    scratch = Scratch(docs.sparkSession, "toxicity")
    try:
        return _learned(spread(_sample(docs, labels, label, fit_rows, scratch)))
    finally:
        scratch.close()


def _learned(sample: DataFrame) -> Grammar:
    n = {r["y"]: r["count"] for r in sample.groupBy("y").count().collect()}
    if not n.get(1) or not n.get(0):
        return Grammar({}, {}, coefficients=(-3.0 if n.get(0) or not n else 3.0, 1.0, 1.0, 0.25, 0.5))

    def count(batches):
        import pandas as pd

        seen: dict[str, list[int]] = {}
        for b in batches:
            for text, y in zip(b["text"], b["y"], strict=True):
                for x in _marks(set(_WORD.findall(text.lower()))):
                    seen.setdefault(x, [0, 0])[y] += 1
            if len(seen) > 400_000:  # hands on what it has; the sums are the same
                yield pd.DataFrame([(k, a, c) for k, (a, c) in seen.items()], columns=["mark", "clean", "toxic"])
                seen = {}
        yield pd.DataFrame([(k, a, c) for k, (a, c) in seen.items()], columns=["mark", "clean", "toxic"])

    sums = sample.select("text", "y").mapInPandas(count, "mark string, clean bigint, toxic bigint").groupBy("mark").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))
    # how much the documents that hold a mark favour label 1, against drawing their labels by chance, in natural logs of the probability
    p, both = n[1] / (n[0] + n[1]), F.col("toxic") + F.col("clean")
    share = F.col("toxic") / both
    gain = F.col("toxic") * F.log(share / p) + F.when(F.col("clean") > 0, F.col("clean") * F.log((1 - share) / (1 - p))).otherwise(0.0)
    odds = F.log((F.col("toxic") + 0.5) / (n[1] + 1)) - F.log((F.col("clean") + 0.5) / (n[0] + 1))
    # few marks pass: there are some millions of them, of which chance takes up none. A beginning's own odds come with that of several words
    sums = sums.withColumn("stem", F.when(F.col("mark").endswith("*"), F.rtrim(F.col("mark"), F.lit("*")))).withColumn("odds", odds)
    good = sums.filter((F.col("toxic") >= 4) & (share > max(PUREST, p)) & (gain > UNLIKELY))
    own = sums.filter(F.col("mark").endswith("*") & ~F.col("mark").endswith("**")).select("stem", F.col("odds").alias("own"))
    good = good.join(own, "stem", "left").select("mark", "stem", "toxic", F.coalesce("own", "odds").alias("odds")).collect()
    weight = lambda odds: min(3.0, max(0.25, odds / 2))
    found: dict[str, tuple[int, float]] = {}
    for r in good:
        if r["stem"]:
            found[r["stem"]] = max(found.get(r["stem"], (0, 0.0)), (r["toxic"], r["odds"]))
    stems: dict[str, float] = {}
    for short in sorted(found, key=lambda x: (len(x), x)):
        if not any(short[:k] in stems or x.startswith(short) for x in stems for k in range(SHORTEST, len(short) + 1)):
            # the longest that says nearly as much: a shorter one only adds other words
            longest = max((x for x in found if x.startswith(short) and found[x][0] >= 0.95 * found[short][0]), key=lambda x: (len(x), x))
            stems[longest] = weight(found[longest][1])
    begins = lambda w: any(w[:k] in stems for k in range(SHORTEST, len(w) + 1))
    words = {r["mark"]: weight(r["odds"]) for r in good if not r["stem"] and not begins(r["mark"])}
    grammar = Grammar(stems, words)
    names = sorted(PRIOR)

    def paths(batches):
        import pandas as pd

        for b in batches:
            found = [grammar.clauses(t) for t in b["text"]]
            adds = [[float(min(3, sum(c[3].get(p, 0) for c in f))) for p in names] for f in found]
            base = [math.log1p(sum(max(0.0, c[2] - sum(n * grammar.values[p] for p, n in c[3].items() if p != LEXICAL)) for c in f)) for f in found]
            yield pd.DataFrame({"adds": adds, "base": base, "y": b["y"], "w": 1 / b["share"]})

    rows = sample.mapInPandas(paths, "adds array<double>, base double, y int, w double").toPandas()
    y, w = rows["y"].to_numpy(float), rows["w"].to_numpy()
    x = np.column_stack([np.ones(len(rows)), rows["base"].to_numpy(), np.asarray(rows["adds"].tolist())])
    prior = np.array([0.0, 0.0, *(PRIOR[p] for p in names)])
    c = _logistic(x, y, w / w.mean(), prior, np.array([0, 1, *(SIGNS[p] for p in names)]), 20.0)
    grammar = Grammar(stems, words, dict(zip(names, c[2:].tolist(), strict=True)))

    def measure(batches):
        import pandas as pd

        for b in batches:
            yield pd.DataFrame({"m": [measures(grammar.clauses(t)) for t in b["text"]], "y": b["y"], "w": 1 / b["share"]})

    rows = sample.mapInPandas(measure, "m array<double>, y int, w double").toPandas()
    x, y, w = np.asarray(rows["m"].tolist()), rows["y"].to_numpy(float), rows["w"].to_numpy()
    return Grammar(stems, words, grammar.values, tuple(_logistic(x, y, w / w.mean(), np.zeros(5), np.array([0, 1, 1, 1, 1]))))


def _logistic(x: np.ndarray, y: np.ndarray, w: np.ndarray, prior: np.ndarray, signs: np.ndarray, penalty: float = 1.0, steps: int = 60) -> np.ndarray:
    """Weighted logistic regression by damped Newton steps; all but the first coefficient are drawn to their prior and kept to their sign."""
    c = prior.astype(float).copy()
    ridge = penalty * np.r_[1e-3, np.ones(len(c) - 1)]
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ c, -30, 30)))
        g = x.T @ (w * (y - p)) - ridge * (c - prior)
        h = (x * (w * p * (1 - p) + 1e-6)[:, None]).T @ x + np.diag(ridge)
        c = c + np.clip(np.linalg.solve(h, g), -1, 1)
        c = np.where(signs > 0, np.maximum(c, 0.0), np.where(signs < 0, np.minimum(c, 0.0), c))
    return c


def score(docs: DataFrame, labels: DataFrame, label: str = "toxic", fit_rows: int = FIT_ROWS, threshold: float = 0.5) -> DataFrame:
    """doc_id, held_out, score, predicted, n_clauses (that matched) and worst (start, end, weight of the heaviest) of every row of docs.

    The score rests on the whole text alone. Null and empty texts hold no clause and have the lowest score; null ids are scored and not
    held out; repeated rows score alike; an empty table gives no rows; other columns are left out. Labels are taken from about
    3 * fit_rows ids at most, the greatest label and the least text where an id has several; without labels of both kinds nothing is learned,
    and the score is near the one kind there is, or low."""
    grammar = learn(docs, labels, label, fit_rows)
    import pyarrow as pa

    worst = pa.struct([("start", pa.int64()), ("end", pa.int64()), ("weight", pa.float64())])

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i, j in slices(b, 1):
                found = [grammar.clauses(x or "") for x in b.column(1).slice(i, j - i).to_pylist()]
                top = [max(f, key=lambda c: c[2], default=None) for f in found]
                arrays = [b.column(0).slice(i, j - i), pa.array([grammar.score(f) for f in found]), pa.array([len(f) for f in found], pa.int64())]
                arrays.append(pa.array([t and {"start": t[0], "end": t[1], "weight": t[2]} for t in top], worst))
                yield pa.RecordBatch.from_arrays(arrays, names=["doc_id", "score", "n_clauses", "worst"])

    kinds = "doc_id bigint, score double, n_clauses bigint, worst struct<start:bigint,end:bigint,weight:double>"
    out = spread(docs.select(F.col("doc_id").cast("bigint"), "text")).mapInArrow(apply, kinds)
    return out.select("doc_id", held_out("doc_id").alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"), "n_clauses", "worst")
