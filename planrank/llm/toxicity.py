"""Toxicity by weak supervision.

Voters, some dozens, are of four kinds:

* topics: fixed lexicons of abusive words by what they say and by language; no label has a part in them;
* families: words and beginnings far more frequent in texts labelled toxic, a voter for each set of them that begins alike, as abuse
  may be in words that no fixed lexicon has; labels choose these entries and have no further part;
* patterns: one, two or three distinct words that begin alike in one of these ways, which also vote clean where there is none;
* a count of entries, which votes clean where there is none.

A generative model of the votes (a class prior, and for each voter or group of correlated voters a table of vote probabilities for
either class) is fitted by expectation maximisation; voters whose votes stay correlated once the class is known share a table, so that
repeated evidence counts once. Its posterior labels train a linear classifier over entries and topics, which scores whole texts.

Defined results: null and empty texts score as texts without entries; a very long text is scored whole, on its distinct words;
repeated rows are scored alike, each by itself; entries that are equally telling are taken in the order of their letters; without
labelled texts of both classes every score is 0; an empty table gives none; classify() doesn't carry other columns, without_toxic()
carries all, whatever their names.
"""

from __future__ import annotations

import re
from collections import Counter
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from planrank.llm.common import fresh, scored, sigmoid, with_column

#: Abusive words by what they say, and by language.
TOPICS = {
    "intelligence": "airhead bonehead brainless cretin dimwit dolt dumb dumbass dunce fool foolish halfwit idiot idiotic idiots imbecile moron moronic morons nitwit numbskull simpleton stupid stupidity",
    "worth": "deadbeat failure good-for-nothing inferior loser losers nobody pathetic pitiful subhuman unworthy useless worthless wretched",
    "disgust": "disgusting dirtbag filth filthy garbage nauseating pig pigs repulsive revolting rotten scum scumbag sickening slime slimeball stinking trash vermin vile",
    "ridicule": "buffoon clown clowns freak freaks joke laughable laughingstock ludicrous ridiculous weirdo",
    "character": "coward cowardly creep crook degenerate hypocrite jerk liar parasite pervert psycho scoundrel sleazy snake traitor",
    "violence": "choke crush destroy hang hurt kill murder punch shoot slaughter strangle suffer",
    "hostility": "abhor despise detest hate hated hateful loathe loathsome",
    "profanity": "arse asshole bastard bitch bollocks bullshit crap cunt damn dick fuck fucking piss prick shit slut twat wanker whore",
    "german": "abschaum arschloch blöd blöde dumm dummkopf dreck dreckig ekelhaft erbärmlich idioten miststück müll nutzlos scheiße schwachkopf schwein trottel versager widerlich wertlos",
    "french": "abruti connard crétin débile dégoûtant déchet imbécile merde minable ordure pathétique salaud stupide",
    "spanish": "asqueroso basura cabrón desgraciado escoria estúpido idiota imbécil inútil mierda patético payaso perdedor tonto",
}
TOPIC_OF = {word: k for k, words in enumerate(TOPICS.values()) for word in words.split()}
PREFIXES = (4, 5, 6)
ENTRIES = 1_500
LEAST_TEXTS = 4
LEAST_RATIO = 20.0
EXPLAINED = 2
MOST_WORDS = 3
_WORDS = re.compile(r"[^\W\d_]+")


def distinct_words(text: str) -> set[str]:
    return set(_WORDS.findall(text.lower()))


def _families(words: set[str]) -> dict[tuple[int, str], list[str]]:
    """The words that begin alike, by length and beginning; whole words by length 0."""
    out: dict[tuple[int, str], list[str]] = {}
    for w in words:
        out[0, w] = [w]
        for n in PREFIXES:
            if len(w) >= n:
                out.setdefault((n, w[:n]), []).append(w)
    return out


@dataclass
class Entries:
    """columns[(length, beginning)][m - 1] is the column of "at least m distinct words begin so", or -1. Length 0: whole words."""

    columns: dict[tuple[int, str], list[int]] = field(default_factory=dict)
    size: int = 0  # entries; the topics' columns follow
    starts: set[str] = field(default_factory=set)  # beginnings of least length, so that few words need a closer look

    def found(self, text: str) -> set[int]:
        n, own = PREFIXES[0], distinct_words(text)
        words = {w for w in own if w[:n] in self.starts}
        out = {self.size + TOPIC_OF[w] for w in own & TOPIC_OF.keys()}
        for family, members in _families(words).items() if words else ():
            if (cols := self.columns.get(family)) is not None:
                out.update(c for c in cols[: len(members)] if c >= 0)
        return out

    def matrix(self, texts: list[str]) -> np.ndarray:
        out = np.zeros((len(texts), self.size + len(TOPICS)), np.float32)
        for r, text in enumerate(texts):
            if cols := self.found(text):
                out[r, list(cols)] = 1
        return out

    def voters(self) -> dict[str, list[int]]:
        """The columns of each voter but the count: a topic, a family of entries that begin alike, or a pattern."""
        out: dict[str, list[int]] = {f"topic {name}": [self.size + k] for k, name in enumerate(TOPICS)}
        for (n, x), columns in sorted(self.columns.items()):
            for m, c in enumerate(columns):
                if c >= 0:
                    out.setdefault(f"family {x[: PREFIXES[0]]}", []).append(c)
                    if n:
                        out.setdefault(f"pattern {m + 1}", []).append(c)
        return out


def _entries(family: tuple[int, str], members: list[str]) -> list[tuple[int, str, int]]:
    return [(*family, m) for m in range(1, min(len(members), MOST_WORDS) + 1)]


def induce(sample: list[tuple[str, int]]) -> Entries:
    """Entries that are LEAST_RATIO times as frequent in toxic texts and that explain some of them.

    From the most telling down, an entry is taken if LEAST_TEXTS toxic texts need it: they have fewer than EXPLAINED words that
    earlier entries match, or it matches such a word itself. So words that only come along in copies of toxic texts are left out.
    """
    words = [distinct_words(t) for t, y in sample if y == 1]
    sizes: Counter = Counter()
    for own in words:
        sizes.update(e for family, members in _families(own).items() for e in _entries(family, members))
    wanted = {(n, x) for (n, x, _), c in sizes.items() if c >= LEAST_TEXTS}
    toxic = [{f: m for f, m in _families(own).items() if f in wanted} for own in words]
    where: dict[tuple[int, str, int], list[int]] = {}
    for k, families in enumerate(toxic):
        for family, members in families.items():
            for e in _entries(family, members):
                if sizes[e] >= LEAST_TEXTS:
                    where.setdefault(e, []).append(k)
    clean, n_clean = Counter(), 0
    for text, y in sample:
        if y == 0:
            n_clean += 1
            starts = {w for w in distinct_words(text) if (0, w) in wanted or any((n, w[:n]) in wanted for n in PREFIXES)}
            for family, members in _families(starts).items():
                if family in wanted:
                    clean.update(_entries(family, members))
    share = (len(toxic) + 1) / (n_clean + 1)
    telling = [e for e, x in where.items() if len(x) + 0.5 >= LEAST_RATIO * share * (clean[e] + 0.5)]
    explained: list[set[str]] = [set() for _ in toxic]
    out = Entries()
    for n, x, m in sorted(telling, key=lambda e: (20 * clean[e] - len(where[e]), e)):
        texts = where[n, x, m]
        needed = sum(len(explained[k]) < EXPLAINED or not explained[k].isdisjoint(toxic[k][n, x]) for k in texts)
        if needed >= LEAST_TEXTS and out.size < ENTRIES:
            for k in texts:
                explained[k].update(toxic[k][n, x])
            out.columns.setdefault((n, x), [-1] * MOST_WORDS)[m - 1] = out.size
            out.size += 1
    out.starts = {x[: PREFIXES[0]] for _, x in out.columns}
    return out


def votes_of(found: np.ndarray, entries: Entries) -> np.ndarray:
    """Votes of each voter on each text: 1 toxic, 0 no opinion, -1 clean. Topics and families never vote clean; the last voter counts entries."""
    voters = entries.voters()
    out = np.zeros((len(found), len(voters) + 1), np.int8)
    for v, (name, columns) in enumerate(voters.items()):
        out[:, v] = np.where(found[:, columns].any(axis=1), 1, -1 if name.startswith("pattern") else 0)
    n = found[:, : entries.size].sum(axis=1)
    out[:, -1] = np.where(n >= 4, 1, np.where(n == 0, -1, 0))
    return out


@dataclass
class LabelModel:
    """Class prior and vote tables; no true label is used."""

    prior: float = 0.5
    groups: list[tuple[int, ...]] = field(default_factory=list)
    tables: list[np.ndarray] = field(default_factory=list)  # of each group: probability of each joint vote, by class
    accuracies: np.ndarray | None = None
    correlations: np.ndarray | None = None

    def _codes(self, votes: np.ndarray) -> list[np.ndarray]:
        return [(votes[:, g].astype(int) + 1) @ (3 ** np.arange(len(g))) for g in self.groups]

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        odds = np.full(len(votes), np.log(self.prior) - np.log(1 - self.prior))
        for code, table in zip(self._codes(votes), self.tables, strict=True):
            odds += np.log(table[code, 1]) - np.log(table[code, 0])
        return sigmoid(odds)

    def _maximise(self, votes: np.ndarray, p: np.ndarray) -> None:
        self.prior = float(np.clip(p.mean(), 1e-3, 1 - 1e-3))
        self.tables = []
        for g, code in zip(self.groups, self._codes(votes), strict=True):
            sums = np.stack([np.bincount(code, 1 - p, 3 ** len(g)), np.bincount(code, p, 3 ** len(g))], axis=1) + 0.5
            self.tables.append(sums / sums.sum(0))

    def fit(self, votes: np.ndarray, rounds: int = 40, correlated: float = 0.25, group: int = 3) -> LabelModel:
        n, m = votes.shape
        start = np.clip(votes.mean(1) * 0.5 + 0.5, 0.05, 0.95)  # the majority's opinion, softly
        self.groups = [(v,) for v in range(m)]
        for again in (True, False):
            p = start
            for _ in range(rounds):
                self._maximise(votes, p)
                p = self.posterior(votes)
            if again:  # what stays correlated once the class is known is put together
                self.correlations = self._left_over(votes, p)
                self.groups = _together(self.correlations, correlated, group)
        cast = votes != 0
        right = np.where(votes == 1, p[:, None], 1 - p[:, None]) * cast
        self.accuracies = right.sum(0) / np.maximum(1, cast.sum(0))
        return self

    @staticmethod
    def _left_over(votes: np.ndarray, p: np.ndarray) -> np.ndarray:
        total = np.zeros((votes.shape[1],) * 2)
        for w in (p, 1 - p):
            share = w.sum() / len(p)
            x = votes - (w @ votes) / max(w.sum(), 1e-9)
            cov = (x * w[:, None]).T @ x / max(w.sum(), 1e-9)
            sd = np.sqrt(np.diag(cov)) + 1e-6
            total += share * cov / np.outer(sd, sd)
        return total


def _together(correlations: np.ndarray, least: float, most: int) -> list[tuple[int, ...]]:
    """Groups of at most `most` voters, joined from the strongest correlation down."""
    m = len(correlations)
    of = {v: {v} for v in range(m)}
    pairs = sorted(((-abs(correlations[a, b]), a, b) for a in range(m) for b in range(a) if abs(correlations[a, b]) >= least))
    for _, a, b in pairs:
        if of[a] is not of[b] and len(of[a]) + len(of[b]) <= most:
            both = of[a] | of[b]
            of.update(dict.fromkeys(both, both))
    return sorted({tuple(sorted(x)) for x in of.values()})


@dataclass
class ToxicityModel:
    entries: Entries | None = None
    weights: np.ndarray | None = None
    label_model: LabelModel | None = None

    def score(self, texts: list[str]) -> np.ndarray:
        if self.weights is None or self.entries is None:
            return np.zeros(len(texts))
        out = np.empty(len(texts))
        for k, text in enumerate(texts):
            cols = sorted(self.entries.found(text))
            out[k] = self.weights[cols].sum() + self.weights[-2] * np.log1p(len(cols)) + self.weights[-1]
        return sigmoid(out)


def _linear(found: np.ndarray, target: np.ndarray, penalty: float = 0.05, rounds: int = 250) -> np.ndarray:
    """Logistic regression on soft labels, by accelerated gradient steps."""
    x = np.column_stack([found, np.log1p(found.sum(1)), np.ones(len(found))]).astype(np.float32)
    v = np.ones(x.shape[1]) / np.sqrt(x.shape[1])
    for _ in range(15):  # the largest curvature, for the step
        v = x.T @ (x @ v)
        v /= np.linalg.norm(v) + 1e-12
    step = 1 / (0.25 * np.linalg.norm(x @ v) ** 2 + penalty)
    shrink = np.full(x.shape[1], penalty)
    shrink[-2:] = 1e-3
    w = z = np.zeros(x.shape[1])
    for k in range(rounds):
        new = z - step * (x.T @ (sigmoid(x @ z) - target) + shrink * z)
        w, z = new, new + k / (k + 3) * (new - w)
    return w


def fit(sample: list[tuple[str, int]]) -> ToxicityModel:
    if len({y for _, y in sample}) < 2:
        return ToxicityModel()
    entries = induce(sample)
    found = entries.matrix([t for t, _ in sample])
    votes = votes_of(found, entries)
    labels = LabelModel().fit(votes)
    return ToxicityModel(entries, _linear(found, labels.posterior(votes)), labels)


def classify(df: DataFrame, model: ToxicityModel, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """The id and the score of every row. The model has at most ENTRIES entries."""
    sent = df.sparkSession.sparkContext.broadcast(model)
    return scored(df, lambda texts: sent.value.score(texts), id_column, text_column)


def without_toxic(df: DataFrame, model: ToxicityModel, threshold: float, text_column: str = "text") -> DataFrame:
    """The rows of df that score less than the threshold, with all columns."""
    sent, name = df.sparkSession.sparkContext.broadcast(model), fresh(df, "__toxicity")
    return with_column(df, text_column, name, T.DoubleType(), lambda texts: sent.value.score(texts)).where(F.col(name) < threshold).select(df.columns)
