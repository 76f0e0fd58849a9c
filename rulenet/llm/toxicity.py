"""Operator 7: toxicity by a weighted finite-state pattern grammar.

Words become symbols (insult, threat, target, negation, reported speech, end of
clause, other).  Five weighted transducers read the symbols in turn and are
composed into one machine ahead of time:

* insult: an insult word is a match; one close behind another is a stronger one;
* threat: a verb of harm is a weak match, and a strong one when a target follows;
* target: an insult just after or just before a word of address is stronger;
* negation: a negation word weakens the matches of the next few words;
* reported speech: a verb of saying weakens what follows it in the clause.

A transition gives a factor for the weight of the word that it reads, and an
echo: the part of the last match's weight that is added when what follows it
makes it stronger.  The weights of a clause's matches are summed; a text's score
is a logistic function of the sum over its clauses.  Insult words differ between
corpora and languages, so the lexicon (words, and beginnings of ``STEMS``
letters that ``FORMS`` words or more share, with their log-odds), the weight of
a threat and the logistic's two numbers are learned from labelled
rows; the words of the other classes are fixed and public.  Only rows of which
crc32(doc_id as text) mod 4 is not 2 are learned from, ``MAX_LABELLED`` at most.
A corpus without threats still has a weight for them: ``PRIOR_THREATS`` toxic
texts with one are added to the counts.

Edge cases: null and empty texts, and texts without a match, get the score of
no match.  Without labels of both kinds the lexicon is empty and every score is
0.  Repeated labelled texts count once in the lexicon.  A row is scored by its
own text alone, whatever its doc_id; a null one is not held out.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulenet.llm.common import id_text, null_ids, pieces, stored

#: Most labelled rows that are learned from (the first by a hash of the id).
MAX_LABELLED = 16_000
#: Letters of a beginning, and different words that must have it; so no part of a single word is an entry.
STEMS, FORMS = (6, 5), 4
#: Probability that some word comes into the lexicon by chance.
CHANCE = 0.05
#: Toxic texts with a threat that are added to the counts.
PRIOR_THREATS = 4
THRESHOLD = 0.3

# Public function words of four languages, by class.
TARGETS = "you your yours u he she they them him her his their tu toi vous ton ta votre vos ils elles lui leur du dich dir ihr euch sie dein deine er usted ustedes tú te vosotros él ella ellos".split()
NEGATIONS = "not no never isn't aren't don't without pas jamais ni aucun nicht kein keine nie niemals ohne nunca jamás ningún sin".split()
REPORTS = "said says say told called wrote quoted reported claims dit disait écrit appelé rapporte sagte sagt schrieb nannte zitiert dijo dice escribió llamó citó".split()
THREATS = "kill hurt destroy beat shoot stab burn tuer frapper détruire brûler töten schlagen zerstören verbrennen matar golpear destruir quemar".split()

OTHER, INSULT, THREAT, TARGET, NEGATION, REPORT, END = range(7)
FIXED = {w: k for k, words in ((TARGET, TARGETS), (NEGATION, NEGATIONS), (REPORT, REPORTS), (THREAT, THREATS)) for w in words}
_TOKENS = re.compile(r"\w+|[.!?;:\n]").findall
_WORDS = re.compile(r"\w+").findall
_STOPS = frozenset(".!?;:\n")


SYMBOLS = 7
_MATCHES = (INSULT, THREAT)
#: Transition: (next state, symbol handed on, factor of this word's weight, share of the last match's weight added).
Step = tuple[int, int, float, float]


class Transducer:
    """Weighted machine with ``table[state][symbol]`` of transitions, starting in state 0."""

    def __init__(self, n_states: int, rule):
        self.n = n_states
        self.table: list[list[Step]] = [[rule(s, x) for x in range(SYMBOLS)] for s in range(n_states)]

    def then(self, other: Transducer) -> Transducer:
        """Composition: the other machine reads what this one hands on; factors multiply, echoes add."""

        def rule(state: int, symbol: int) -> Step:
            a, b = divmod(state, other.n)
            a, middle, f, x = self.table[a][symbol]
            b, out, g, y = other.table[b][middle]
            return a * other.n + b, out, f * g, x + y

        return Transducer(self.n * other.n, rule)


def insult(reach: int = 2, again: float = 1.25) -> Transducer:
    """State: words that the last insult still reaches."""

    def rule(state: int, x: int) -> Step:
        if x == INSULT:
            return reach, x, again if state else 1.0, 0.0
        return (0 if x == END else max(0, state - 1)), x, 1.0, 0.0

    return Transducer(reach + 1, rule)


def threat(reach: int = 3, bare: float = 0.5, aimed: float = 3.0) -> Transducer:
    """State: words within which a target makes the last threat a strong one."""

    def rule(state: int, x: int) -> Step:
        if x == THREAT:
            return reach, x, bare, 0.0
        if x == TARGET and state:
            return 0, x, 1.0, aimed
        return (0 if x == END else max(0, state - 1)), x, 1.0, 0.0

    return Transducer(reach + 1, rule)


def target(before: int = 4, after: int = 2, factor: float = 1.25) -> Transducer:
    """State: words that the last target still reaches, and words within which the next one reaches back to an insult."""

    def rule(state: int, x: int) -> Step:
        ahead, back = divmod(state, after + 1)
        if x == TARGET:
            return before * (after + 1), x, 1.0, factor - 1 if back else 0.0
        if x == END:
            return 0, x, 1.0, 0.0
        ahead = max(0, ahead - 1)
        if x == INSULT:
            return ahead * (after + 1) + (0 if state // (after + 1) else after), x, factor if state // (after + 1) else 1.0, 0.0
        return ahead * (after + 1) + max(0, back - 1), x, 1.0, 0.0

    return Transducer((before + 1) * (after + 1), rule)


def negation(reach: int = 3, factor: float = 0.1) -> Transducer:
    """State: words that the last negation still reaches."""

    def rule(state: int, x: int) -> Step:
        if x == NEGATION:
            return reach, x, 1.0, 0.0
        return (0 if x == END else max(0, state - 1)), x, factor if state and x in _MATCHES else 1.0, 0.0

    return Transducer(reach + 1, rule)


def reported(factor: float = 0.1) -> Transducer:
    """State: whether a verb of saying came in this clause."""

    def rule(state: int, x: int) -> Step:
        return (0 if x == END else 1 if x == REPORT else state), x, factor if state and x in _MATCHES else 1.0, 0.0

    return Transducer(2, rule)


def grammar() -> Transducer:
    return insult().then(threat()).then(target()).then(negation()).then(reported())


def word_list() -> Transducer:
    """No grammar: every match counts the same wherever it stands; for comparison."""
    return Transducer(1, lambda state, x: (0, x, 1.0, 0.0))


_GRAMMAR = grammar()


class Scorer:
    """Lexicon, weight of a threat, grammar and calibration; small, and sent with the task."""

    def __init__(self, lexicon: dict[str, float], slope: float = 1.0, shift: float = 0.0, threat_weight: float = 2.0, machine: Transducer | None = None):
        self.lexicon, self.slope, self.shift, self.threat_weight = lexicon, slope, shift, threat_weight
        self.table = (machine or _GRAMMAR).table
        self.threats = frozenset(THREATS)
        self.seen: dict[str, float] = {}

    def weight(self, word: str) -> float:
        """Weight of an insult: the word's own entry or that of its beginning (written with a hyphen); 0 if none."""
        known = self.seen.get(word)
        if known is None:
            if len(self.seen) > 500_000:
                self.seen.clear()
            known = 0.0
            if word not in FIXED:
                entries = [word, *(word[:n] + "-" for n in STEMS if len(word) > n)]
                known = next((self.lexicon[e] for e in entries if e in self.lexicon), 0.0)
            self.seen[word] = known
        return known

    def matched(self, text: str) -> list[float]:
        """Weights of the clauses with a match, in order."""
        lower = text.lower()
        words = set(_WORDS(lower))
        if self.threats.isdisjoint(words) and not any(map(self.weight, words)):
            return []
        clauses, total, last, state = [], 0.0, 0.0, 0
        weight, table = self.weight, self.table
        for token in _TOKENS(lower):
            own = weight(token)
            symbol = INSULT if own else END if token in _STOPS else FIXED.get(token, OTHER)
            state, _, factor, echo = table[state][symbol]
            if echo:
                total += last * echo
            if symbol in _MATCHES:
                last = (own or self.threat_weight) * factor
                total += last
            elif symbol == END:
                if total:
                    clauses.append(total)
                total = last = 0.0
        if total:
            clauses.append(total)
        return clauses

    def evidence(self, text: str) -> float:
        return math.log1p(sum(self.matched(text)))

    def score(self, evidence: float) -> float:
        if not self.lexicon:
            return 0.0
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, self.slope * evidence + self.shift))))


def training_rows(docs: DataFrame, labels: DataFrame, limit: int = MAX_LABELLED) -> DataFrame:
    """doc_id, text, toxic of the labelled rows that may be learned from."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).where(F.col("toxic").isNotNull() & (F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 != 2))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(limit)
    return id_text(docs).join(F.broadcast(chosen), "doc_id")


def learn_lexicon(rows: DataFrame) -> tuple[dict[str, float], float]:
    """(word -> log-odds of the words that texts labelled toxic have and others hardly have, weight of a threat)."""
    any_text, any_threat = "", "\0"

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: dict[int, Counter] = {0: Counter(), 1: Counter()}
        for b in batches:
            for text, toxic in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                words = set(_WORDS(text.lower()))
                counts[int(toxic > 0)].update(words | {any_text} | ({any_threat} if not words.isdisjoint(THREATS) else set()))
        for toxic in (0, 1):
            words = list(counts[toxic])
            yield pa.RecordBatch.from_arrays([pa.array(words, pa.string()), pa.array([toxic] * len(words), pa.int32()), pa.array([counts[toxic][w] for w in words], pa.int64())], ["word", "toxic", "n"])

    once = rows.groupBy(F.xxhash64("text").alias("h")).agg(F.first("text").alias("text"), F.max("toxic").alias("toxic")).select("text", "toxic")
    counted = stored(once.mapInArrow(work, "word string, toxic int, n long").groupBy("word").agg(F.sum(F.when(F.col("toxic") == 1, F.col("n")).otherwise(0)).alias("bad"), F.sum(F.when(F.col("toxic") == 0, F.col("n")).otherwise(0)).alias("good")), "words")
    forms = [counted.where(F.char_length("word") > n).groupBy(F.concat(F.substring("word", 1, n), F.lit("-")).alias("word")).agg(F.sum("bad").alias("bad"), F.sum("good").alias("good"), F.sum((F.col("bad") > 0).cast("int")).alias("forms")).where(F.col("forms") >= FORMS).drop("forms") for n in STEMS]
    entries = counted.unionByName(forms[0]).unionByName(forms[1])
    totals = {r["word"]: (r["bad"], r["good"]) for r in counted.where(F.col("word").isin(any_text, any_threat)).collect()}
    n_bad, n_good = totals.get(any_text, (0, 0))
    threats_bad, threats_good = totals.get(any_threat, (0, 0))
    if not n_bad or not n_good:
        return {}, 0.0
    # what comes back is bounded by the labelled sample
    found = entries.where((F.length("word") > 0) & (F.col("word") != any_threat) & (F.col("bad") >= 3) & (F.col("bad") * n_good > 4 * F.col("good") * n_bad))
    kept = {r["word"]: (r["bad"], r["good"]) for r in found.collect()}

    def odds(bad: float, good: float) -> float:
        return math.log((bad + 0.5) / (n_bad + 1)) - math.log((good + 0.5) / (n_good + 1))

    # a word must be far more toxic than chance would make one of so many words
    share, words = n_bad / (n_bad + n_good), counted.where("bad + good >= 3").count()

    def surprise(bad: int, good: int) -> float:
        n = bad + good
        return bad * math.log(bad / n / share) + (good * math.log(good / n / (1 - share)) if good else 0.0)

    lexicon = {w: odds(*n) for w, n in kept.items() if w not in FIXED and odds(*n) > 1.5 and surprise(*n) > math.log(max(2, words) / CHANCE)}
    return lexicon, max(0.0, odds(threats_bad + PRIOR_THREATS, threats_good))


def _fit(x: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Logistic regression of one variable, slightly regularised, by Newton steps."""
    a, b = 0.0, 0.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a * x + b, -30, 30)))
        w = p * (1 - p) + 1e-9
        g = np.array([((y - p) * x).sum() - 0.01 * a, (y - p).sum() - 0.01 * b])
        h = np.array([[(w * x * x).sum() + 0.01, (w * x).sum()], [(w * x).sum(), w.sum() + 0.01]])
        step = np.linalg.solve(h, g)
        step *= min(1.0, 2.0 / max(1e-9, float(np.abs(step).max())))
        a, b = a + step[0], b + step[1]
        if np.abs(step).max() < 1e-8:
            break
    return float(a), float(b)


def train(docs: DataFrame, labels: DataFrame, limit: int = MAX_LABELLED) -> Scorer:
    rows = training_rows(docs, labels, limit)
    lexicon, threat_weight = learn_lexicon(rows)
    if not lexicon:
        return Scorer({})
    bare = Scorer(lexicon, threat_weight=threat_weight)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([bare.evidence(t) for t in b.column(0).to_pylist()], pa.float64()), b.column(1)], ["x", "toxic"])

    got = rows.select("text", "toxic").mapInArrow(work, "x double, toxic int").toPandas()
    y = (got["toxic"].to_numpy() > 0).astype(float)
    slope, shift = _fit(got["x"].to_numpy(), y)
    return Scorer(lexicon, slope, shift, threat_weight)


def score_documents(docs: DataFrame, scorer: Scorer, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, held_out, score, predicted, n_clauses of every text; no shuffle."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, texts in pieces(batches):
            matched = [scorer.matched(t) for t in texts]
            scores = [scorer.score(math.log1p(sum(m))) for m in matched]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(scores, pa.float64()), pa.array([int(s >= threshold) for s in scores], pa.int32()), pa.array([len(m) for m in matched], pa.int32())], ["doc_id", "score", "predicted", "n_clauses"])

    scored = id_text(docs).mapInArrow(work, "doc_id long, score double, predicted int, n_clauses int")
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))
    return null_ids(scored).select("doc_id", held_out.alias("held_out"), "score", "predicted", "n_clauses")
