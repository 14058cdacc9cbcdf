"""Toxicity scores by weak supervision.

Voters.  Lexicons of insults that are fixed below, lexicons that are learned from labelled training rows
(whole words and word beginnings whose share among toxic rows is far above that among clean ones), and
patterns (shouting, exclamation, second person).  A voter says 1 or 0 for every document.

Label model.  A latent class per document with, for every voter, the chance of its vote in each class (its
accuracies), estimated by expectation maximisation over all rows outside the held-out fold, labelled or not: a
row's votes are one pattern of bits, Spark counts the rows per pattern and label, and the model is fitted to
these counts, of which there are ``3 * 2**voters`` at most.  A row's own label is one more voter: labelled rows start the
estimation and so say which class is which, and the label's own accuracies are estimated too, with a prior that trusts
it, so voters that agree overrule it.  Correlations between voters within a class are estimated from the posterior
residuals; a voter's log odds are divided by its number of effective copies, ``1 + sum r**2``.

Classifier.  A linear (logistic) model over lexicon counts, single lexicon entries and pattern rates, fitted to
the posteriors of the label model.  Its score is a function of the text alone.

The classifier and the learned lexicons are fitted on at most ``SAMPLE`` labelled rows per class and ``SAMPLE`` rows
without a label, the least by a hash of the id, all outside the held-out fold (a documented bound); their texts stay in the
tasks, and only entries and rows of features reach the driver.  Scoring covers every row.

Defined cases: null text is scored as the empty text; repeated rows get equal scores; a null doc_id counts
as not held out; labels of one id that contradict one another are no vote; of rows that share an id one text is in the
sample; without a labelled row of both classes the fixed lexicons alone decide; other columns pass through ``reject``.
"""

from __future__ import annotations

import re
from collections import Counter
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubemix.llm.common import discard, settle, tidied

SAMPLE = 4000  # labelled rows per class, and rows without a label
THRESHOLD = 0.7
MOST = 240  # learned entries
LEARNED = 4  # voters of learned entries, the surest entries in the first
SILENT = 0.25  # weight of a row without a label, times how sure its posterior is
START = 0.95  # posterior that a label starts with
LABEL_HITS, LABEL_FALSE = 0.95, 0.005  # prior of a label's accuracies, which counts as much as all labelled rows
DOUBT = 2.5  # standard errors that a learned entry's log odds are lowered by
FOLDS, HELD_OUT = 3, 1

# General insults, by theme, in the corpus's languages.
LEXICONS = {
    "mind": "idiot idiots stupid moron morons dumb fool imbecile dumm idioten trottel bete imbécile estúpido tonto imbécil",
    "worth": "worthless pathetic useless loser losers wertlos versager perdant minable inútil perdedor patético",
    "filth": "trash scum garbage filth disgusting vermin abschaum müll dreck ordure déchet basura escoria asqueroso",
    "scorn": "clown clowns freak coward creep pig feigling schwein lâche porc payaso cobarde cerdo",
}
WORD = re.compile(r"[^\W\d_]+")
SHOUT = re.compile(r"\b[A-Z]{4,}\b")
SECOND = re.compile(r"\b(?:you|your|du|dein|tu|ton|usted|vous)\b", re.I)
PREFIXES = (4, 5, 6)


def parts(word: str) -> list[str]:
    """A word's entries: itself and its beginnings."""
    return ["=" + word] + [f"{n}:{word[:n]}" for n in PREFIXES if len(word) >= n]


@dataclass
class Model:
    entries: dict[str, int]  # entry -> column
    family: np.ndarray  # column -> lexicon number
    names: list[str]
    weights: np.ndarray = field(default_factory=lambda: np.zeros(0))
    _known: dict = field(default_factory=dict, repr=False)

    def columns_of(self, word: str) -> tuple[int, ...]:
        hit = self._known.get(word)
        if hit is None:
            hit = tuple(c for p in parts(word) if (c := self.entries.get(p)) is not None)
            if len(self._known) > 300_000:
                self._known.clear()
            self._known[word] = hit
        return hit

    def features(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """Dense row (entry presence, lexicon counts and rates, patterns, one) and the voters' row."""
        words = Counter(WORD.findall(text.lower()))
        n = max(1, sum(words.values()))
        single = np.zeros(len(self.family))
        counts = np.zeros(len(self.names))
        for word, times in words.items():
            for c in self.columns_of(word):
                single[c] = 1.0
                counts[self.family[c]] += times
        shout = len(SHOUT.findall(text))
        loud = text.count("!")
        second = words["you"] + words["your"] + words["du"] + words["tu"] + words["vous"] + words["usted"]
        rates = np.array([shout, loud, second]) / n
        row = np.concatenate([single, np.log1p(counts), np.minimum(1.0, 10 * counts / n), np.minimum(1.0, 5 * rates), [1.0]])
        votes = np.concatenate([counts > 0, [shout > 2, loud > 2, second > 3]]).astype(np.float64)
        return row, votes

    def scores(self, texts: list[str | None]) -> np.ndarray:
        """Few texts at a time: the rows are dense."""
        out = np.empty(len(texts))
        for at in range(0, len(texts), 256):
            rows = np.array([self.features(t or "")[0] for t in texts[at : at + 256]])
            out[at : at + 256] = 1 / (1 + np.exp(-np.clip(rows @ self.weights, -30, 30)))
        return out


def label_model(
    votes: np.ndarray, times: np.ndarray | None = None, labels: np.ndarray | None = None, rounds: int = 100
) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Posterior of class 1 per row, chance of a vote 1 per class and voter, correlations, prior.

    votes: rows x voters of 0, 1 or nan (no vote); times: how often each row stands for; labels: 0, 1 or nan, the last
    voter, which has a prior and no discount, and whose rows start the estimation.  With labels each class
    has two kinds of rows, with few and with many votes, so voters of one class may go together."""
    times = np.ones(len(votes)) if times is None else np.asarray(times, dtype=np.float64)
    n = len(votes)
    kinds = np.array([0, 1] if labels is None else [0, 0, 1, 1])  # the class of each kind of rows
    start = np.ones(n, bool)
    if labels is not None:
        votes, start = np.column_stack([votes, labels]), ~np.isnan(labels)
    there = ~np.isnan(votes)
    filled = np.where(there, votes, 0.0)
    k = votes.shape[1]
    pseudo, aim = np.full((2, k), 0.5), np.array([[0.4], [0.6]]) * np.ones(k)
    share = filled.sum(1) / np.maximum(1, there.sum(1))
    if labels is None:
        one = np.clip(share / max(1e-9, share.max()), 0.02, 0.98)
        post = np.column_stack([1 - one, one])
    else:
        one = np.where(start, np.where(labels == 1, START, 1 - START), 0.5)
        heard, post = filled[:, :-1].sum(1), np.empty((n, 4))
        for y, p in ((0, 1 - one), (1, one)):
            mine = labels == y
            many = np.clip(0.5 + 0.3 * np.sign(heard - (heard[mine] @ times[mine]) / times[mine].sum()), 0.2, 0.8)
            post[:, 2 * y], post[:, 2 * y + 1] = p * (1 - many), p * many
        aim[1, -1], aim[0, -1] = LABEL_HITS, LABEL_FALSE
        pseudo[:, -1] = [times[labels == 0].sum(), times[labels == 1].sum()]
    discount, corr, last = np.ones(k), np.eye(k), post
    for turn in range(rounds):
        mass = (times * (start if turn == 0 else 1.0))[:, None] * post
        prior = np.clip(mass.sum(0) / mass.sum(), 1e-5, None)
        rate = np.empty((len(kinds), k))
        for c, y in enumerate(kinds):
            rate[c] = (mass[:, c] @ filled + pseudo[y] * aim[y]) / (mass[:, c] @ there + pseudo[y])
        if labels is not None:  # a label is as good in either kind
            for y in (0, 1):
                both = mass[:, kinds == y].sum(1)
                rate[kinds == y, -1] = (both @ filled[:, -1] + pseudo[y, -1] * aim[y, -1]) / (both @ there[:, -1] + pseudo[y, -1])
        rate = np.clip(rate, 1e-3, 1 - 1e-3)
        if turn % 10 == 9:  # dependence within the kinds
            centred = np.where(there, filled - post @ rate, 0.0) * np.sqrt(times)[:, None]
            spread = np.sqrt((centred**2).sum(0)) + 1e-9
            corr = (centred.T @ centred) / np.outer(spread, spread)
            discount = 1 / np.maximum(1.0, (corr**2).sum(0))
            discount[-1] = 1.0 if labels is not None else discount[-1]
        logit = np.log(prior) + (filled * discount) @ np.log(rate).T + ((there - filled) * discount) @ np.log(1 - rate).T
        logit -= logit.max(axis=1, keepdims=True)
        post = np.exp(logit)
        post /= post.sum(axis=1, keepdims=True)
        if np.abs(post - last).max() < 1e-6 and turn > 20:
            break
        last = post
    mass = times @ post
    by_class = np.array([mass[kinds == y] @ rate[kinds == y] / mass[kinds == y].sum() for y in (0, 1)])
    ones = post[:, kinds == 1].sum(1)
    return ones, by_class, corr, np.array([mass[kinds == y].sum() / mass.sum() for y in (0, 1)])


def fit_logistic(x: np.ndarray, target: np.ndarray, weight: np.ndarray | None = None, *, ridge: float = 0.5, steps: int = 25) -> np.ndarray:
    """Newton steps on the ridge-penalised cross entropy with soft targets."""
    weight = np.ones(len(x)) if weight is None else weight
    w = np.zeros(x.shape[1])
    penalty = np.full(x.shape[1], ridge)
    penalty[-1] = 1e-4
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        grad = x.T @ (weight * (p - target)) + penalty * w
        hess = (x.T * (weight * np.maximum(p * (1 - p), 1e-6))) @ x + np.diag(penalty)
        step = np.linalg.solve(hess, grad)
        w -= step
        if np.abs(step).max() < 1e-7:
            break
    return w


def _with_entries(learned: list[str] | None) -> Model:
    """A model without weights; ``learned`` is None where there is nothing to learn from."""
    entries: dict[str, int] = {}
    family: list[int] = []
    names = list(LEXICONS)
    for i, words in enumerate(LEXICONS.values()):
        for word in words.split():
            if "=" + word not in entries:
                entries["=" + word] = len(family)
                family.append(i)
    if learned is not None:
        names += [f"learned {i}" for i in range(LEARNED)]
        for i, entry in enumerate(learned):
            if entry not in entries:
                entries[entry] = len(family)
                family.append(len(LEXICONS) + LEARNED * i // len(learned))
    return Model(entries, np.array(family, dtype=np.int64), names)


def fold(key: str, folds: int):
    return F.coalesce(F.pmod(F.crc32(F.col(key).cast("string").cast("binary")), F.lit(folds)), F.lit(-1))


def _entry_counts(batches):
    """toxic, text -> entry, ones, zeros: texts of each class that hold the entry, and the number of texts under null."""
    for batch in batches:
        seen = (Counter(), Counter())
        for y, text in zip(batch.column(0).to_pylist(), batch.column(1)):
            seen[y].update({p for w in set(WORD.findall(text.as_py().lower())) for p in parts(w)})
            seen[y][None] += 1
        names = list(seen[0] | seen[1])
        for at in range(0, len(names), 50_000):
            some = names[at : at + 50_000]
            yield pa.RecordBatch.from_arrays(
                [pa.array(some, pa.string()), *[pa.array([seen[y][e] for e in some], pa.int64()) for y in (1, 0)]], names=["entry", "ones", "zeros"]
            )


def learn_entries(taught: DataFrame, *, most: int = MOST) -> list[str]:
    """Entries that are far commoner among toxic texts (taught: toxic, text), by smoothed log odds times the root of
    the support; the surest first."""
    counts = taught.select("toxic", "text").mapInArrow(tidied(_entry_counts), "entry string, ones long, zeros long")
    counts = counts.groupBy("entry").agg(F.sum("ones").alias("ones"), F.sum("zeros").alias("zeros"))
    counts = settle(counts, name="entries")
    n = counts.where("entry IS NULL").first()
    n1, n0 = (n.ones, n.zeros) if n else (0, 0)
    odds = F.log((F.col("ones") + 0.5) / (n1 + 1)) - F.log((F.col("zeros") + 0.5) / (n0 + 1))
    error = F.sqrt(1 / (F.col("ones") + 0.5) + 1 / (F.col("zeros") + 0.5))
    ranked = counts.where(F.col("entry").isNotNull() & (F.col("ones") >= max(4, 0.004 * n1)) & (odds - DOUBT * error > 1.0))
    chosen = ranked.select("entry", odds.alias("odds"), (odds * F.sqrt("ones")).alias("rank")).orderBy(F.desc("rank"), F.desc("entry"))
    found = sorted(chosen.limit(most).collect(), key=lambda r: (-r.odds, r.entry))
    discard(counts)
    return [r.entry for r in found]


def _bits(votes: np.ndarray) -> int:
    return int(votes @ (1 << np.arange(len(votes))))


def _patterns(model: Model):
    """k, text -> k, bits: the votes of every row."""

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                bits = [_bits(model.features(t or "")[1]) for t in batch.column(1).slice(at, 256).to_pylist()]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, 256), pa.array(bits, pa.int64())], names=["k", "bits"])

    return run


def _features(model: Model):
    """toxic, text -> toxic, bits and the row of features."""

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                rows = [model.features(t) for t in batch.column(1).slice(at, 256).to_pylist()]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(at, 256), pa.array([_bits(v) for _, v in rows], pa.int64()), pa.array([x.astype(np.float32).tobytes() for x, _ in rows], pa.binary())],
                    names=["toxic", "bits", "row"],
                )

    return run


def _posteriors(patterns: list, voters: int) -> dict[tuple[int, int | None], float]:
    """(bits, label) -> posterior, from rows of bits, toxic, n."""
    bits = np.array([r.bits for r in patterns], dtype=np.int64)
    votes = (bits[:, None] >> np.arange(voters) & 1).astype(np.float64)
    labels = np.array([np.nan if r.toxic is None else r.toxic for r in patterns])
    post = label_model(votes, np.array([r.n for r in patterns]), labels)[0]
    return {(r.bits, r.toxic): p for r, p in zip(patterns, post.tolist())}


def train(docs: DataFrame, labels: DataFrame, *, key: str = "doc_id", text: str = "text", sample: int = SAMPLE) -> Model:
    """A model from the rows outside the held-out fold."""
    spark = docs.sparkSession
    teach = (
        labels.select(F.col(key).cast("long").alias("k"), F.col("toxic").cast("int").alias("toxic"))
        .where(F.col("k").isNotNull() & F.col("toxic").isin(0, 1) & (fold("k", FOLDS) != HELD_OUT))
        .groupBy("k").agg(F.min("toxic").alias("toxic"), F.max("toxic").alias("most")).where("toxic = most").select("k", "toxic")
    )
    held = docs.select(F.col(key).cast("long").alias("k"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    held = held.where(fold("k", FOLDS) != HELD_OUT)
    least = lambda rows: [r.k for r in rows.orderBy(F.xxhash64("k"), "k").limit(sample).collect()]

    def picked(rows: list[tuple]) -> DataFrame:
        """toxic, text of the given ids, at most 2 * sample; one text per id."""
        chosen = F.broadcast(spark.createDataFrame(rows, "k long, toxic int"))
        return settle(held.join(chosen, "k").groupBy("k", "toxic").agg(F.min_by("text", F.xxhash64("text")).alias("text")).select("toxic", "text"), name="taught")

    taught = picked([(k, y) for y in (0, 1) for k in least(teach.where(F.col("toxic") == y))])
    if {r.toxic for r in taught.select("toxic").distinct().collect()} != {0, 1}:  # the fixed lexicons alone
        model = _with_entries(None)
        model.weights = np.concatenate([np.zeros(len(model.family)), np.full(len(model.names), 4.0), np.zeros(len(model.names) + 3), [-3.0]])
        return model
    model = _with_entries(learn_entries(taught))
    voters = len(model.names) + 3
    votes = settle(held.mapInArrow(tidied(_patterns(model)), "k long, bits long"), name="votes")
    known = votes.where("k IS NOT NULL").join(teach, "k", "left").select("bits", "toxic")
    known = known.unionByName(votes.where("k IS NULL").select("bits", F.lit(None).cast("int").alias("toxic")))
    patterns = known.groupBy("bits", "toxic").agg(F.count(F.lit(1)).alias("n")).orderBy("bits", "toxic").collect()  # at most 3 * 2**voters
    posterior = _posteriors(patterns, voters)
    silent = picked([(k, None) for k in least(votes.where("k IS NOT NULL").select("k").distinct().join(teach, "k", "left_anti"))])
    rows = taught.unionByName(silent).mapInArrow(tidied(_features(model)), "toxic int, bits long, row binary").collect()  # at most 3 * sample
    rows.sort(key=lambda r: (r.bits, -1 if r.toxic is None else r.toxic, bytes(r.row)))
    discard(taught, silent, votes)
    seen = np.array([np.frombuffer(r.row, dtype=np.float32) for r in rows]).astype(np.float64)
    target = np.array([posterior[r.bits, r.toxic] for r in rows])
    labelled = np.array([r.toxic is not None for r in rows])
    model.weights = fit_logistic(seen, target, np.where(labelled, 1.0, SILENT * np.abs(2 * target - 1)))
    return model


def score(docs: DataFrame, labels: DataFrame, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, score: one row per row of ``docs``."""
    model = train(docs, labels, key=key, text=text)

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                texts = batch.column(1).slice(at, 256).to_pylist()
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(at, 256), pa.array(model.scores(texts), pa.float64())],
                    names=["doc_id", "score"],
                )

    return docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(
        tidied(run), "doc_id long, score double"
    )


def reject(docs: DataFrame, labels: DataFrame, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` without the rows whose text is predicted toxic; all columns unchanged."""
    model = train(docs, labels, key=key, text=text)
    at = docs.columns.index(text)

    def run(batches):
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                piece = batch.slice(i, 256)
                keep = model.scores(piece.column(at).to_pylist()) < THRESHOLD
                yield piece.filter(pa.array(keep))

    return docs.mapInArrow(tidied(run), docs.schema)


def op10_toxicity(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    return score(docs, labels).select(
        "doc_id",
        (fold("doc_id", FOLDS) == HELD_OUT).alias("held_out"),
        "score",
        (F.col("score") >= THRESHOLD).cast("int").alias("predicted"),
    )
