"""Toxicity by weak supervision: voters from learned lexicons and word patterns, a generative model of their votes, and a
linear classifier trained on its posterior labels."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import in_batches, lowered, text_buffers, word_hashes

#: Bytes of the word beginnings that pattern voters look at; a whole word counts as length 0.
BEGINNINGS = (3, 4, 5, 6, 7, 8)
#: Labelled rows (expected number) from which everything is learned: a documented bound.
SAMPLE = 6000
#: UTF-8 bytes of text that the sample may hold; with longer texts, it has fewer rows.
SAMPLE_BYTES = 96 << 20
#: Terms kept as features, and voters of each kind.
TERMS, VOTERS = 2048, 12
#: Occurrences from which a term counts as frequent in a text.
OFTEN = 3
#: Nats that two voters share given the label, below which they count as independent.
SHARED = 0.02


def doc_terms(data: np.ndarray, bounds: np.ndarray, lengths: tuple[int, ...] = (0, *BEGINNINGS)) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(row, term hash) of all words (length 0) and word beginnings of many texts, length by length. A word is a run of
    ASCII letters and digits and of non-ASCII characters; A-Z count as a-z."""
    data = lowered(data)
    inside = np.zeros(len(data) + 2, bool)
    inside[1:-1] = ((data >= 97) & (data <= 122)) | ((data >= 48) & (data <= 57)) | (data >= 128)
    edge = np.zeros(len(data) + 1, bool)
    edge[bounds] = True
    starts = np.flatnonzero(inside[1:] & (~inside[:-1] | edge))
    ends = np.flatnonzero(inside[:-1] & (~inside[1:] | edge))
    row = np.searchsorted(bounds, starts, side="right") - 1
    for n in lengths:
        if not n:
            yield row, word_hashes(data, starts, ends)
        else:
            long = ends - starts > n
            yield row[long], word_hashes(data, starts[long], starts[long] + n) ^ np.uint64(n)


def _blocks(bounds: np.ndarray, most: int = 2 << 20) -> Iterator[tuple[int, int]]:
    """Row ranges of about ``most`` bytes, so that working memory does not follow the sample."""
    at, n = 0, len(bounds) - 1
    while at < n:
        end = max(at + 1, int(np.searchsorted(bounds, bounds[at] + most, side="right")) - 1)
        yield at, end
        at = end


def _rows_with(data: np.ndarray, bounds: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (term, row) of one length, by term, and how often the row has it."""
    terms, rows, counts = [], [], []
    for a, b in _blocks(bounds):
        for row, term in doc_terms(data[bounds[a] : bounds[b]], bounds[a : b + 1] - bounds[a], (length,)):
            order = np.lexsort((term, row))
            row, term = row[order], term[order]
            once = np.ones(len(term), bool)
            once[1:] = (term[1:] != term[:-1]) | (row[1:] != row[:-1])
            at = np.flatnonzero(once)
            terms.append(term[at])
            rows.append((row[at] + a).astype(np.int32))
            counts.append(np.minimum(np.diff(np.append(at, len(term))), 255).astype(np.uint8))
    if not terms:
        return np.zeros(0, np.uint64), np.zeros(0, np.int32), np.zeros(0, np.uint8)
    term, row, count = np.concatenate(terms), np.concatenate(rows), np.concatenate(counts)
    order = np.argsort(term, kind="stable")
    return term[order], row[order], count[order]


@dataclass
class LabelModel:
    """Votes (+1 toxic, -1 clean, 0 none) given the unseen label. Voters are not independent: each but a root depends on the
    label and, where the two share SHARED nats, on one other voter, along the forest that holds most of what voters share beyond
    the label; so two voters that say the same count as little more than one."""

    prior: float
    parents: np.ndarray  # [voter]: the voter it depends on, -1 for none
    chances: np.ndarray  # [label, parent's vote + 1, vote + 1, voter]
    accuracies: np.ndarray  # [label, voter]: chance of the right vote among those cast
    correlations: np.ndarray  # [voter, voter]: what two voters share given the label, in nats

    @classmethod
    def fit(cls, votes: np.ndarray, prior: float, rounds: int = 200) -> LabelModel:
        """Expectation maximisation, begun from the majority of the votes; the tree is chosen anew every ten rounds."""
        n, k = votes.shape
        seen = (votes[:, :, None] == np.array([-1, 0, 1])).reshape(n, 3 * k).astype(np.float32)
        posterior = 1 / (1 + np.exp(-(votes.sum(axis=1) + np.log(prior / (1 - prior)) / 4)))
        model = cls(prior, np.full(k, -1), np.zeros((2, 3, 3, k)), np.zeros((2, k)), np.zeros((k, k)))
        for r in range(rounds):
            was = posterior
            weights = [np.maximum(w, 1e-9).astype(np.float32) for w in (1 - posterior, posterior)]
            pairs = np.stack([(seen.T @ (seen * w[:, None])).reshape(k, 3, k, 3).astype(float) for w in weights])
            if r % 10 == 0:
                model.correlations = _shared_information(pairs)
                model.parents = _best_tree(model.correlations)
            model._estimate(pairs)
            model.prior = float(np.clip(posterior.mean(), 1e-4, 1 - 1e-4))
            posterior = model.posterior(votes)
            if r % 10 and np.abs(posterior - was).max() < 1e-5:
                break
        return model

    def _estimate(self, pairs: np.ndarray) -> None:
        for label in (0, 1):
            own = np.einsum("jaja->ja", pairs[label]) + 0.5
            alone = own / own.sum(axis=1, keepdims=True)
            self.accuracies[label] = alone[:, 2 if label else 0] / (alone[:, 0] + alone[:, 2])
            for j, parent in enumerate(self.parents.tolist()):
                if parent < 0:
                    self.chances[label, :, :, j] = alone[j]
                else:
                    # a vote of the parent that is hardly seen leaves the voter to itself
                    joint = pairs[label, parent, :, j, :] + 2 * alone[j]
                    self.chances[label, :, :, j] = joint / joint.sum(axis=1, keepdims=True)

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        logs = np.log(self.chances[1]) - np.log(self.chances[0])
        total = np.full(len(votes), np.log(self.prior / (1 - self.prior)))
        for j, parent in enumerate(self.parents.tolist()):
            total += logs[votes[:, parent] + 1 if parent >= 0 else 1, votes[:, j] + 1, j]
        return 1 / (1 + np.exp(-np.clip(total, -30, 30)))


def _shared_information(pairs: np.ndarray) -> np.ndarray:
    """Mutual information of each two voters given the label, from weighted counts [label, voter, vote, voter, vote]."""
    k = pairs.shape[1]
    total, out = pairs.sum(axis=(2, 4))[:, 0, 0], np.zeros((k, k))
    for label in (0, 1):
        joint = pairs[label] + 0.1
        joint = joint / joint.sum(axis=(1, 3), keepdims=True)
        apart = joint.sum(axis=3, keepdims=True) * joint.sum(axis=1, keepdims=True)
        out += total[label] / total.sum() * (joint * np.log(joint / apart)).sum(axis=(1, 3))
    np.fill_diagonal(out, 0)
    return out


def _best_tree(weights: np.ndarray) -> np.ndarray:
    """Parents in the spanning tree of the greatest weight, from voter 0; ties go to the lesser voter."""
    k = len(weights)
    parents, best = np.full(k, -1), np.full(k, -1.0)
    inside = np.zeros(k, bool)
    now = 0
    for _ in range(k):
        inside[now] = True
        nearer = ~inside & (weights[now] > best)
        best[nearer], parents[nearer] = weights[now][nearer], now
        if inside.all():
            break
        now = int(np.argmax(np.where(inside, -2.0, best)))
    return np.where(best >= SHARED, parents, -1)


@dataclass
class Model:
    """A linear classifier over hashed terms: a weight where a term occurs, and a further one where it occurs OFTEN times.
    ``labels`` is the generative model it was trained with, for inspection."""

    terms: np.ndarray
    weights: np.ndarray  # [term, (occurs, occurs often)]
    bias: float
    labels: LabelModel | None = None

    def score(self, data: np.ndarray, bounds: np.ndarray) -> np.ndarray:
        row, term, often = _hits(data, bounds, self.terms)
        logit = np.full(len(bounds) - 1, self.bias)
        if len(row):
            np.add.at(logit, row, self.weights[term, 0] + np.where(often, self.weights[term, 1], 0))
        return 1 / (1 + np.exp(-np.clip(logit, -30, 30)))


def _hits(data: np.ndarray, bounds: np.ndarray, terms: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, term and whether it occurs OFTEN times, for the (sorted) terms that occur in each row."""
    if not len(terms):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, bool)
    maybe = np.zeros(1 << 20, bool)
    maybe[(terms >> np.uint64(44)).astype(np.int64)] = True
    found = []
    for row, term in doc_terms(data, bounds):
        some = np.flatnonzero(maybe[(term >> np.uint64(44)).astype(np.int64)])
        at = np.minimum(np.searchsorted(terms, term[some]), len(terms) - 1)
        same = terms[at] == term[some]
        found.append(row[some][same].astype(np.int64) * len(terms) + at[same])
    pair, count = np.unique(np.concatenate(found), return_counts=True)
    return pair // len(terms), pair % len(terms), count >= OFTEN


def fit(texts: pa.Array, toxic: np.ndarray) -> Model:
    """Learn from labelled texts. Without both labels among them there is nothing to learn: every score is then the share
    of toxic rows (0 without rows)."""
    data, bounds = text_buffers(texts)
    n, bad = len(bounds) - 1, int(toxic.sum())
    if not bad or bad == n:
        share = bad / n if n else 0.0
        return Model(np.zeros(0, np.uint64), np.zeros((0, 2)), float(np.log((share + 1e-9) / (1 - share + 1e-9))))
    picked = []
    for length in (0, *BEGINNINGS):
        term, row, count = _rows_with(data, bounds, length)
        for often in (False, True):
            some = count >= OFTEN if often else slice(None)
            r, t = row[some], term[some]
            first = np.flatnonzero(np.concatenate([[True], t[1:] != t[:-1]])) if len(t) else np.zeros(0, int)
            if not len(first):
                continue
            in_bad, in_all = np.add.reduceat(toxic[r].astype(np.int64), first), np.diff(np.append(first, len(t)))
            odds = np.log((in_bad + 0.5) / (bad + 1)) - np.log((in_all - in_bad + 0.5) / (n - bad + 1))
            good = (in_bad >= 4) & (odds > np.log(12)) & (in_all - in_bad <= 0.15 * in_bad)
            picked += [(o * np.sqrt(b), t_, often, length) for o, b, t_ in zip(odds[good].tolist(), in_bad[good].tolist(), t[first[good]].tolist(), strict=True)]
    picked = sorted(picked, reverse=True)[:TERMS]
    terms = np.array(sorted({t for _, t, _, _ in picked}), np.uint64)
    if not len(terms):
        return Model(terms, np.zeros((0, 2)), float(np.log(bad / (n - bad))))
    place = {t: k for k, t in enumerate(terms.tolist())}
    column = np.full((len(terms), 2), -1)
    for k, (_, t, often, _) in enumerate(picked):
        column[place[t], int(often)] = k
    found = [(r + a, t, o) for a, b in _blocks(bounds) for r, t, o in [_hits(data[bounds[a] : bounds[b]], bounds[a : b + 1] - bounds[a], terms)]]
    row, term, often = (np.concatenate(x) for x in zip(*found, strict=True))
    x = np.zeros((n, len(picked) + 1), np.float32)
    x[row, column[term, 0]] = 1
    x[row[often], column[term[often], 1]] = 1
    x = np.ascontiguousarray(x[:, :-1])  # the last column took what has none
    votes = _votes(x, np.array([length for *_, length in picked]))
    labels = LabelModel.fit(votes, bad / n)
    weights, bias = _logistic(x, labels.posterior(votes))
    return Model(terms, np.append(weights, 0)[column], bias, labels)


def _votes(x: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """VOTERS lexicons (whole words) and VOTERS patterns (beginnings), dealt out evenly, that vote toxic where they hit;
    and one voter of either kind that votes clean where none of its kind hits, toxic where two or more do."""
    columns = []
    for kind in (lengths == 0, lengths > 0):
        own = np.flatnonzero(kind)
        columns += [(x[:, own[k::VOTERS]].sum(axis=1) > 0).astype(np.int64) for k in range(min(VOTERS, len(own)))]
        some = x[:, own].sum(axis=1)
        columns.append(np.where(some == 0, -1, np.where(some >= 2, 1, 0)))
    return np.stack(columns, axis=1).astype(np.int64)


def _logistic(x: np.ndarray, y: np.ndarray, penalty: float = 1e-3, rounds: int = 300) -> tuple[np.ndarray, float]:
    """Logistic regression on soft labels, by accelerated gradient steps with an L2 penalty."""
    n, k = x.shape
    step = 4.0 / (max(1.0, float((x * x).sum(axis=1).mean())) + 1)
    w = np.zeros(k + 1)
    ahead = w.copy()
    for r in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ ahead[:-1].astype(np.float32) + ahead[-1], -30, 30)))
        gap = (p - y).astype(np.float32)
        grad = np.append(x.T @ gap / n + penalty * ahead[:-1], gap.mean())
        new = ahead - step * grad
        ahead, w = new + r / (r + 3) * (new - w), new
    return w[:-1], float(w[-1])


def learn(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Model:
    """Fit on about ``sample`` labelled rows of ``docs`` (and SAMPLE_BYTES of text), chosen by a digest of the id; only rows whose crc32 of the id's
    text modulo 4 is not 2 are used. Null labels are left out; of contradicting labels the greater one counts."""
    crc = F.crc32(F.col("doc_id").cast("string").cast("binary"))
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic"))
    known = known.filter(F.col("doc_id").isNotNull() & F.col("toxic").isNotNull() & (crc % 4 != 2)).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    n = known.count()
    dice = F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(1_000_000))
    known = known.filter(dice < F.lit(min(1_000_000, int(1_000_000 * sample / max(n, 1)) + 1)))
    # about ``sample`` ids, whatever the size of the tables
    some = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(known), "doc_id")
    size = some.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    if size > SAMPLE_BYTES:
        some = some.filter(F.pmod(F.xxhash64("doc_id", F.lit(13)), F.lit(1_000_000)) < F.lit(int(1_000_000 * SAMPLE_BYTES / size)))
    # one text of more than the bound would exceed it alone
    rows = some.filter(F.octet_length("text").isNull() | (F.octet_length("text") <= SAMPLE_BYTES)).select("doc_id", "text", "toxic").toArrow()
    rows = rows.sort_by("doc_id").combine_chunks()
    texts = rows.column("text").combine_chunks()
    return fit(texts.cast(pa.string()) if not isinstance(texts, pa.ChunkedArray) else pa.array([], pa.string()), rows.column("toxic").to_numpy().astype(np.int64))


def score_documents(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id and score of every row. Null or empty text: the classifier's bias alone."""
    terms, weights, bias = model.terms, model.weights, model.bias

    def score(batches):
        own = Model(terms, weights, bias)
        for batch in in_batches(batches, 1 << 20):
            data, bounds = text_buffers(batch.column("text"))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(own.score(data, bounds))], ["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(score, "doc_id long, score double")


def drop_toxic(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """The rows of ``docs`` (its columns) that score below ``threshold``. The score is taken from the text in place, so
    rows keep their columns and nothing is joined."""
    model = learn(docs, labels)
    terms, weights, bias = model.terms, model.weights, model.bias

    def keep(batches):
        own = Model(terms, weights, bias)
        for batch in in_batches(batches, 1 << 20):
            yield batch.filter(pa.array(own.score(*text_buffers(batch.column("text"))) < threshold))

    return docs.mapInArrow(keep, docs.schema)
