"""Toxicity by a weighted finite-state grammar of clauses.

Words become symbols by a lexicon: insults (words and stems learned from the labelled rows, weighted by their log-odds), and the grammar's
own threats, targets, negations, verbs of reported speech and clause marks. Four transducers rewrite the symbol string - reported
speech, negation, targets, threats - and their composition is one deterministic machine. The symbol that it gives a term
says what share of the term's weight its clause gets: all of it where the term is aimed at somebody, little where it
stands alone, next to none where it is denied or only reported. A text's score is a logistic fit on the sums.
"""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from entity_engine.llm.common import Memo, crc_mod, load, map_texts, strings, training_texts

#: Labelled rows of each label that the lexicon and the logistic fit use: the documented bound of the sample.
PER_LABEL = 3000
#: Different surroundings in which a word must stand in toxic texts, and the least lower bound of its log-odds, to be an insult.
SUPPORT, LOG_ODDS = 6, 2.0
#: Lengths of word stems, the different words of a stem, and the least lower bound of its log-odds.
STEMS, STEM_WORDS, STEM_ODDS = (4, 5, 6, 7, 8), 8, 3.0

OTHER, INSULT, THREAT, TARGET, NEGATION, REPORT, MARK = range(7)
#: Symbols of the inner tapes.
QUOTED, NEGATED, AIMED, AIMED_THREAT = range(7, 11)
SYMBOLS = 11

# Fixed word lists of the grammar.
THREATS = "kill hurt destroy murder stab shoot burn beat attack strangle die"
TARGETS = "you your yours yourself u they them their he him his she her these those people"
NEGATIONS = "not no never isn't aren't wasn't don't doesn't didn't nobody cannot can't without"
REPORTS = "said says say called calls quoted quotes quote claimed claims wrote writes reported alleged according accused"

#: Weight of a threat, as a log-odds.
THREAT_WEIGHT = 4.0
#: Share of a term's weight by the symbol that the machine gives it.
SHARES = {INSULT: 0.2, AIMED: 1.0, NEGATED: 0.02, QUOTED: 0.02, AIMED_THREAT: 1.0}


@dataclass
class Transducer:
    """Deterministic and without empty moves: (state, symbol) -> (symbol out, state), the identity where nothing is said."""

    start: int = 0
    arcs: dict = field(default_factory=dict)

    def step(self, state: int, symbol: int) -> tuple[int, int]:
        return self.arcs.get((state, symbol), (symbol, state))

    def compose(self, after: Transducer) -> Transducer:
        """The machine that passes its output to ``after``; only state pairs that can be reached are made."""
        numbers, todo, arcs = {(self.start, after.start): 0}, [(self.start, after.start)], {}
        while todo:
            pair = todo.pop()
            for symbol in range(SYMBOLS):
                middle, a = self.step(pair[0], symbol)
                out, b = after.step(pair[1], middle)
                if (a, b) not in numbers:
                    numbers[a, b] = len(numbers)
                    todo.append((a, b))
                arcs[numbers[pair], symbol] = (out, numbers[a, b])
        return Transducer(0, arcs)


def window(trigger: int, rewrites: dict[int, int], reach: int) -> Transducer:
    """For ``reach`` symbols after ``trigger``, until a clause mark, symbols are rewritten."""
    arcs = {}
    for state in range(reach + 1):
        for symbol in range(SYMBOLS):
            after = reach if symbol == trigger else 0 if symbol == MARK else max(0, state - 1)
            arcs[state, symbol] = (rewrites.get(symbol, symbol) if state else symbol, after)
    return Transducer(0, arcs)


def grammar() -> Transducer:
    """Lexicon tape to weighted tape: reported speech, then negation, then targets of insults and of threats."""
    reported = window(REPORT, {INSULT: QUOTED, THREAT: OTHER}, 10)
    negated = window(NEGATION, {INSULT: NEGATED, THREAT: OTHER}, 3)
    aimed = window(TARGET, {INSULT: AIMED}, 5)
    threat = window(THREAT, {TARGET: AIMED_THREAT}, 3)
    return reported.compose(negated).compose(aimed).compose(threat)


def core(token: str) -> str:
    return token.lower().strip("\"'.,;:!?()[]{}<>|*#$%&-_/\\")


@dataclass
class Lexicon:
    """word -> (symbol, weight); stem -> (symbol, weight) for inflected forms that are no entries themselves."""

    words: dict[str, tuple[int, float]]
    stems: dict[str, tuple[int, float]] = field(default_factory=dict)

    def entry(self, token: str) -> tuple[int, float, bool]:
        """(symbol, weight, whether a clause ends after the token)."""
        word = core(token)
        found = self.words.get(word)
        if found is None and self.stems:
            found = next((self.stems[word[:k]] for k in STEMS if word[:k] in self.stems and len(word) >= k), None)
        symbol, weight = found or (OTHER, 0.0)
        return symbol, weight, token[-1] in ".!?;:" if token else False


def grammar_words() -> dict[str, tuple[int, float]]:
    """The lexicon before anything is learned: no insult is in it."""
    out = {}
    for symbol, listed, weight in ((TARGET, TARGETS, 0.0), (NEGATION, NEGATIONS, 0.0), (REPORT, REPORTS, 0.0), (THREAT, THREATS, THREAT_WEIGHT)):
        out |= {w: (symbol, weight) for w in listed.split()}
    return out


def log_odds(a: int, b: int, n: Counter) -> tuple[float, float]:
    """Log-odds of the toxic label given a word in ``a`` toxic and ``b`` other texts, and its lower bound (5 %)."""
    odds = float(np.log((a + 0.5) / (n[1] + 1)) - np.log((b + 0.5) / (n[0] + 1)))
    return odds, odds - 1.64 * float(np.sqrt(1 / (a + 0.5) + 1 / (b + 0.5)))


def learn_lexicon(rows: list[tuple[str, int]], support: int = SUPPORT, least: float = LOG_ODDS) -> Lexicon:
    """Insults are the words, and the stems of many words, whose presence speaks for the toxic label. Copies do not add
    support: a word's surroundings (the words beside it) must differ."""
    around, has, n = defaultdict(set), (Counter(), Counter()), Counter(y for _, y in rows)
    forms = defaultdict(set)
    for text, y in rows:
        tokens = [core(t) for t in text.split()]
        for i, w in enumerate(tokens):
            if y and w.isalpha():
                if len(around[w]) < support:
                    around[w].add((tokens[i - 1] if i else "", tokens[i + 1] if i + 1 < len(tokens) else ""))
        found = {w for w in tokens if w.isalpha()}
        has[bool(y)].update(found | {("stem", w[:k]) for w in found for k in STEMS if len(w) > k})
        if y:
            for w in found:
                for k in STEMS:
                    if len(w) > k and len(forms[w[:k]]) < STEM_WORDS:
                        forms[w[:k]].add(w)
    words, stems = grammar_words(), {}
    for w, beside in around.items():
        if len(beside) >= support and w not in words:
            odds, low = log_odds(has[1][w], has[0][w], n)
            if low >= least:
                words[w] = (INSULT, odds)
    for stem, found in forms.items():
        if len(found) >= STEM_WORDS:
            odds, low = log_odds(has[1]["stem", stem], has[0]["stem", stem], n)
            if low >= STEM_ODDS:
                stems[stem] = (INSULT, odds)
    return Lexicon(words, stems)


@dataclass
class ToxicityModel:
    lexicon: Lexicon
    machine: Transducer
    weights: np.ndarray
    bias: float

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "memo"}

    def clauses(self, text: str) -> tuple[int, list[float]]:
        """(words, scores of the matched clauses) of a text."""
        if not hasattr(self, "memo"):
            self.memo = Memo(self._code)
        tokens = text.split()
        codes = np.fromiter(map(self.memo.__getitem__, tokens), np.int64, len(tokens))
        hot = np.flatnonzero((codes >> 1 == INSULT) | (codes >> 1 == THREAT))
        if not len(hot):
            return len(tokens), []
        ends = np.flatnonzero(codes & 1)
        starts = np.concatenate(([0], ends + 1))
        scores = []
        for k in np.unique(np.searchsorted(ends, hot)).tolist():
            a, b = int(starts[k]), int(ends[k]) + 1 if k < len(ends) else len(tokens)
            if score := self._clause(tokens[a:b]):
                scores.append(score)
        return len(tokens), scores

    def _code(self, token: str) -> int:
        symbol, _, end = self.lexicon.entry(token)
        return symbol << 1 | end

    def _clause(self, tokens: list[str]) -> float:
        state, total, threat = self.machine.start, 0.0, 0.0
        for token in tokens:
            symbol, weight, _ = self.lexicon.entry(token)
            out, state = self.machine.step(state, symbol)
            if symbol == THREAT:
                threat = weight if out == THREAT else 0.0
            total += SHARES.get(out, 0.0) * (threat if out == AIMED_THREAT else weight)
            if token.endswith(","):
                _, state = self.machine.step(state, MARK)
        return total

    def features(self, text: str) -> np.ndarray:
        return np.log1p([sum(self.clauses(text)[1])])

    def score(self, text: str) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.features(text) @ self.weights + self.bias, -30, 30))))


def fit_rows(rows: list[tuple[str, int]], shares: dict[int, float]) -> ToxicityModel:
    """From (text, label) rows; ``shares``: the labels' counts in the population that was sampled."""
    model = ToxicityModel(learn_lexicon(rows), grammar(), np.zeros(1), -2.0)
    y = np.array([bool(r[1]) for r in rows], float)
    if not len(y) or y.min() == y.max():
        model.weights = np.array([2.0])
        return model
    x = np.stack([model.features(t) for t, _ in rows])
    x = np.hstack((x, np.ones((len(x), 1))))
    share = {k: shares.get(k, 1) / max(1, (y == k).sum()) for k in (0, 1)}
    w = np.where(y == 1, share[1], share[0])
    w = w / w.mean()
    beta = np.zeros(x.shape[1])
    ridge = np.diag([1e-2] * (x.shape[1] - 1) + [1e-6]) * 10
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        step = np.linalg.solve((x * (w * p * (1 - p))[:, None]).T @ x + ridge, x.T @ (w * (y - p)) - ridge @ beta)
        beta += step
        if np.abs(step).max() < 1e-8:
            break
    model.weights, model.bias = beta[:-1], float(beta[-1])
    return model


def fit(docs: DataFrame, labelled: DataFrame, label: str = "toxic", per_label: int = PER_LABEL) -> ToxicityModel:
    rows = labelled.filter(F.col(label).isNotNull())
    shares = {int(r[0]): r[1] for r in rows.groupBy(label).count().collect()}
    return fit_rows([(t, int(y)) for t, y in training_texts(docs, rows, label, per_label)], shares)


def detect(docs: DataFrame, model: ToxicityModel) -> DataFrame:
    """doc_id and score (0 to 1) of every document's whole text.

    ``docs`` has doc_id and text; other columns are ignored. Null and empty texts match nothing and get the score of a
    text without a matched clause. Repeated rows are each scored. An empty table gives an empty result.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches) -> Iterator[dict]:
        for batch in batches:
            texts = strings(batch.column(1))
            yield {"doc_id": batch.column(0), "score": [shared.value.score(t) for t in texts]}

    return map_texts(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), run, "doc_id bigint, score double")


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels")
    model = fit(docs, labels.filter(crc_mod("doc_id", 3) != 1))
    scored = detect(docs, model)
    return scored.select("doc_id", (crc_mod("doc_id", 3) == 1).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))
