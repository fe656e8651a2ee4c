"""Toxicity by weak supervision.

Voters: words of a seed lexicon, words mined from labelled texts, patterns
(openings of words, also mined, that catch inflected or coded forms; shouting;
runs of exclamation marks). Each votes "toxic" where it occurs and abstains
elsewhere. A generative label model, fitted to the votes alone by expectation
maximisation that begins at how many voters agree, estimates how often each
voter fires in either class and how strongly voters fire together beyond what
the class explains; correlated voters share one weight. A linear classifier is
then trained on the posteriors and scores every text. Labels only choose the
mined voters.

Words are runs of ASCII letters and bytes above 127. They and their openings
are 64-bit identifiers, so mining and scoring are array work.

The sample that voters and models learn from is bounded: `per_class` toxic and
three times as many other labelled texts, of bounded length each and in all;
copies and near copies in it count once.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from leanarchive.llm.tables import crc_held_out, map_arrow
from leanarchive.llm.textbytes import LOWER, U64, column, mix, runs, shingle_sets, slices, string_ids, text_parts

#: Seed lexicon: common insults of four languages.
SEED_WORDS = ("idiot", "moron", "stupid", "scum", "loser", "trash", "worthless", "pathetic", "disgusting", "imbecile", "dumbass", "bastard", "arschloch", "dummkopf", "abschaum", "connard", "salaud", "ordure", "imbécil", "estúpido", "basura", "cabrón")
OPENINGS = (3, 4, 5, 6)
SHOUT, BANG = U64(1), U64(2)
_LETTER = np.zeros(256, dtype=bool)
_LETTER[[*range(65, 91), *range(97, 123), *range(128, 256)]] = True
_UPPER = np.zeros(256, dtype=bool)
_UPPER[65:91] = True


def features(data: np.ndarray, offsets: np.ndarray, wanted: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(identifier, text) of all words, openings and patterns; only those in `wanted` (sorted) if given."""
    table = None
    if wanted is not None:
        table = np.zeros(1 << 16, dtype=bool)
        table[(wanted & U64(0xFFFF)).astype(np.int64)] = True
    ids, rows = [], []

    def add(identifier: np.ndarray, row: np.ndarray) -> None:
        if wanted is not None:
            maybe = table[(identifier & U64(0xFFFF)).astype(np.int64)]
            identifier, row = identifier[maybe], row[maybe]
            at = np.minimum(np.searchsorted(wanted, identifier), len(wanted) - 1)
            ok = wanted[at] == identifier if len(wanted) else np.zeros(len(identifier), bool)
            identifier, row = identifier[ok], row[ok]
        ids.append(identifier)
        rows.append(row)

    letters, capitals = np.zeros(len(offsets) - 1, np.int64), np.zeros(len(offsets) - 1, np.int64)
    for first, part, at in text_parts(data, offsets):
        low = LOWER[part]
        start, end = runs(_LETTER[part], at)
        row = np.searchsorted(at, start, side="right") - 1 + first
        add(string_ids(low, start, end), row)
        for k in OPENINGS:
            longer = end - start > k
            add(mix(string_ids(low, start[longer], start[longer] + k) + U64(k)), row[longer])
        for total, table_of in ((letters, _LETTER), (capitals, _UPPER)):
            sums = np.concatenate(([0], np.cumsum(table_of[part], dtype=np.int32)))
            total[first : first + len(at) - 1] += sums[at[1:]] - sums[at[:-1]]
        s, e = runs(part == ord("!"), at)
        bang = np.unique(np.searchsorted(at, s[e - s >= 2], side="right") - 1 + first)
        add(np.full(len(bang), BANG), bang)
    loud = np.flatnonzero((letters >= 20) & (2 * capitals > letters))
    add(np.full(len(loud), SHOUT), loud)
    return (np.concatenate(ids), np.concatenate(rows)) if ids else (np.zeros(0, np.uint64), np.zeros(0, np.int64))


def votes_of(texts: list[str], voters: np.ndarray) -> np.ndarray:
    """0/1 matrix of texts by voters (sorted identifiers)."""
    data, offsets = column(pa.array(texts, type=pa.string()))
    ids, rows = features(data, offsets, voters)
    out = np.zeros((len(texts), len(voters)))
    out[rows, np.searchsorted(voters, ids)] = 1
    return out


def mine_voters(texts: list[str], toxic: np.ndarray, least: int = 4, odds: float = 20.0, surprise: float = 6.0, most: int = 600) -> np.ndarray:
    """Seed voters, and identifiers at least `odds` times as frequent in toxic texts, in `least` of them.

    As very many rare words are candidates, chance alone puts some into toxic
    texts only. An identifier's texts must be unlikelier than one in
    e ** surprise over all candidates together (binomial tail bound).
    """
    data, offsets = column(pa.array(SEED_WORDS))
    seeds = string_ids(LOWER[data], offsets[:-1], offsets[1:])
    data, offsets = column(pa.array(texts, type=pa.string()))
    ids, rows = features(data, offsets)
    order = np.lexsort((rows, ids))
    ids, rows = ids[order], rows[order]
    new = np.ones(len(ids), dtype=bool)
    new[1:] = (ids[1:] != ids[:-1]) | (rows[1:] != rows[:-1])
    ids, rows = ids[new], rows[new]
    names, at = np.unique(ids, return_inverse=True)
    bad = np.bincount(at, weights=toxic[rows], minlength=len(names))
    good = np.bincount(at, minlength=len(names)) - bad
    n_bad, n_good = toxic.sum(), len(toxic) - toxic.sum()
    ratio = ((bad + 0.5) / (n_bad + 1)) / ((good + 0.5) / (n_good + 1))
    base = np.clip(n_bad / max(1, len(toxic)), 1e-6, 1 - 1e-6)
    part = np.clip(bad / np.maximum(bad + good, 1), 1e-9, 1 - 1e-9)
    gain = (bad + good) * (part * np.log(part / base) + (1 - part) * np.log((1 - part) / (1 - base)))
    chosen = np.flatnonzero((bad >= least) & (ratio >= odds) & (gain >= np.log(max(2, (bad >= least).sum())) + surprise))
    # the surest first; what only repeats toxic texts that surer ones hold twice already would add its errors alone
    precision = np.round(bad[chosen] / (bad[chosen] + good[chosen]), 3)
    chosen = chosen[np.lexsort((-bad[chosen], -precision))]
    first = np.concatenate(([0], np.cumsum(np.bincount(at, minlength=len(names)))))
    held, picked = np.zeros(len(toxic)), []
    for k in chosen.tolist():
        texts_of = rows[first[k] : first[k + 1]]
        texts_of = texts_of[toxic[texts_of] > 0]
        if len(picked) < most and (held[texts_of] < 2).sum() >= max(2, 0.05 * len(texts_of)):
            picked.append(k)
            held[texts_of] += 1
    chosen = np.array(picked, dtype=np.int64)
    return np.unique(np.concatenate([seeds, names[chosen], np.array([SHOUT, BANG])]))


#: Voters with more evidence than this tell the classes apart; a text is silent where none of them fires.
TELLING = 1.0


@dataclass
class LabelModel:
    """Class prior, firing rates of each voter in either class, log odds of silence, and which voters fire together."""

    prior: float
    fires: np.ndarray
    silence: float
    together: np.ndarray

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        """Voters that fired together count once: each one's evidence is divided by the number of its fired companions."""
        evidence = np.log(self.fires[1] / self.fires[0])
        companions = np.maximum(votes @ self.together, 1)
        z = np.log(self.prior / (1 - self.prior)) + (votes * evidence / companions).sum(axis=1) + np.where(silent_texts(votes, self.fires), self.silence, 0.0)
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def silent_texts(votes: np.ndarray, fires: np.ndarray) -> np.ndarray:
    return votes[:, np.log(fires[1] / fires[0]) > TELLING].sum(axis=1) == 0


def fit_label_model(votes: np.ndarray, doubt: np.ndarray | float = 0.25, rounds: int = 25, linked: float = 0.5) -> LabelModel:
    """Accuracies by expectation maximisation from votes alone, begun where each voter that fires leaves its `doubt` of what doubt there was.

    Correlations come from residuals given the class. Voters whose residuals
    correlate by `linked` or more are companions. Abstaining voters say nothing
    one by one: classes are mixed, and each of their kinds has voters of its own.
    """
    n, m = votes.shape
    post = np.clip(1 - np.exp(votes @ np.log(np.broadcast_to(doubt, m))), 0.01, 0.99)
    together = np.eye(m)
    for k in range(rounds):
        fires = np.stack([((1 - post) @ votes + 0.05) / ((1 - post).sum() + 1), (post @ votes + 0.05) / (post.sum() + 0.1)])
        fires = np.clip(fires, 1e-4, 1 - 1e-4)
        silent = silent_texts(votes, fires)
        quiet = np.log((post[silent].sum() + 0.5) / (post.sum() + 1)) - np.log(((1 - post)[silent].sum() + 0.5) / ((1 - post).sum() + 1))
        if k % 5 == 0:
            residual = votes - np.outer(1 - post, fires[0]) - np.outer(post, fires[1])
            scale = np.sqrt((residual**2).mean(axis=0)) + 1e-9
            together = ((residual.T @ residual) / n / np.outer(scale, scale) >= linked).astype(float)
            np.fill_diagonal(together, 1)
        model = LabelModel(float(np.clip(post.mean(), 1e-3, 0.999)), fires, float(quiet), together)
        post = model.posterior(votes)
    return model


@dataclass
class Scorer:
    voters: np.ndarray
    weights: np.ndarray
    bias: float

    def scores(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        ids, rows = features(data, offsets, self.voters)
        seen = np.unique(rows * len(self.voters) + np.searchsorted(self.voters, ids))
        z = self.bias + np.bincount(seen // len(self.voters), weights=self.weights[seen % len(self.voters)], minlength=len(offsets) - 1)
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def fit_linear(x: np.ndarray, y: np.ndarray, ridge: float = 0.005, rounds: int = 60) -> tuple[np.ndarray, float]:
    """Logistic regression on soft labels by Newton steps."""
    a = np.hstack([x, np.ones((len(x), 1))])
    w, penalty = np.zeros(a.shape[1]), np.full(a.shape[1], ridge)
    penalty[-1] = 1e-6
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        step = np.linalg.solve((a * (p * (1 - p) + 1e-6)[:, None]).T @ a + np.diag(penalty), a.T @ (y - p) - penalty * w)
        w = w + np.clip(step, -4, 4)
        if np.abs(step).max() < 1e-6:
            break
    return w[:-1], float(w[-1])


def train(texts: list[str], toxic: list[int]) -> Scorer:
    """From a labelled sample; near copies count once."""
    seen, kept = set(), []
    data, offsets = column(pa.array(texts, type=pa.string()))
    for i, s in enumerate(shingle_sets(data, offsets)):
        keys = {(toxic[i], int(x)) for x in s[:2]}
        if not keys & seen:
            kept.append(i)
        seen |= keys
    texts, labels = [texts[i] for i in kept], np.array([toxic[i] for i in kept], dtype=float)
    voters = mine_voters(texts, labels)
    votes = votes_of(texts, voters)
    if not len(texts):
        return Scorer(voters, np.where(np.isin(voters, [SHOUT, BANG]), 0.0, 5.0), -3.0)
    # words speak for themselves at first, loudness hardly
    post = fit_label_model(votes, np.where(np.isin(voters, [SHOUT, BANG]), 0.95, 0.25)).posterior(votes)
    weights, bias = fit_linear(votes, post)
    return Scorer(voters, weights, bias)


def fit(docs: DataFrame, labels: DataFrame, per_class: int = 1500, most_chars: int = 1 << 16, most_bytes: int = 12 << 20) -> Scorer:
    """A scorer from labels of rows that aren't held out; without labels, the seed lexicon decides.

    The sample: `per_class` toxic and three times as many other identifiers in
    the order of a hash; their texts of at most `most_chars` characters, while
    those of a class hold at most `most_bytes`. Identifiers whose labels
    conflict, null identifiers and null labels are left out. Rows of docs that
    repeat an identifier are texts of their own, as far as twice `per_class`
    times the class's share reaches. Reruns give the same sample.
    """
    known = labels.select("doc_id", "toxic").where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~crc_held_out("doc_id"))
    known = known.groupBy("doc_id").agg(F.min("toxic").alias("toxic"), F.max("toxic").alias("most")).where("toxic = most").select("doc_id", "toxic", F.xxhash64("doc_id", F.lit(5)).alias("luck"))
    chosen = [known.where(F.col("toxic") == k).orderBy("luck", "doc_id").limit(n) for k, n in ((1, per_class), (0, 3 * per_class))]
    texts = docs.select("doc_id", "text").where(F.length("text") <= most_chars)
    sample = []
    for few, n in zip(chosen, (per_class, 3 * per_class), strict=True):
        # `few` has n rows at most, and so has the bounded list it is joined to twice as many
        found = texts.join(F.broadcast(few), "doc_id").orderBy("luck", "doc_id", F.xxhash64("text"), "text").limit(2 * n)
        size, first = 0, []
        for r in found.select("doc_id", "text", "toxic").toLocalIterator():
            size += len(r["text"].encode())
            if size > most_bytes:
                break
            first.append((r["doc_id"], r["text"], r["toxic"]))
        sample += first
    sample.sort()
    return train([r[1] for r in sample], [r[2] for r in sample])


def score(docs: DataFrame, scorer: Scorer, text: str = "text", id_col: str = "doc_id") -> DataFrame:
    """(doc_id, score): 0 to 1 for every whole text, null and empty ones too (they have no voter).

    Every row gives one row, rows that repeat an identifier and rows without one
    too; equal texts score alike. Other columns of docs are not read.
    """

    def run(batches):
        np.seterr(over="ignore")
        for batch in slices(batches, 1):
            value = scorer.scores(*column(batch.column(1)))
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(value, type=pa.float64())], names=["doc_id", "score"])

    return map_arrow(docs.select(id_col, text), run, "doc_id long, score double")
