"""Document log-likelihoods: a smoothed unigram base and a gated recurrent language model in numpy.

Counts.  Every training row adds to the counts of all its tokens: a task sums its own words and sends one
row per word; words are then summed by Spark.  The counts of the most frequent words (``HEAD`` at most)
go to the tasks; tokens of all other words meet their counts in a join.

Model.  A gated recurrent unit reads the tokens; the vocabulary is the most frequent words (``VOCABULARY``,
and ``GROWTH`` times the root of the number of training rows where that is more), the end token and one
token for all other words.  The output softmax is factored: a class first, then a
word within it; classes are bins of equal training mass by frequency.  Output biases start as the logs of
the counts of the whole training part, so before any step the model is the unigram model.  A word outside
the vocabulary has the chance of the other-words token times its share (c + 0.5) among all such words and
one unseen word, so the chances of all words sum to one.

Training is truncated backpropagation through time: windows of ``WINDOW`` tokens, the state carried from
window to window.  The driver makes a first start on ``TEACH`` rows (the least by a hash of the id); then
every training row is learned from by its own task.  Rows are dealt into ``ROUNDS`` by a hash; in a round each
task moves its own copy of the network over its rows of that round, and the copies are averaged by their
tokens, block by block in Spark, to start the next one.  Only the averaged network reaches the driver.
Scoring carries the state through the whole of every document.

Defined cases: null and empty texts are the end token alone; without training rows the base is
log10(0.5 / 0.5) = 0 per token and the model has the end and other-words tokens only; repeated rows get
equal scores; a null doc_id counts as a training row; other columns do not take part.
"""

from __future__ import annotations

import copy
import heapq
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubemix.llm.common import hold_memory, one_thread, settle, tidied

FOLDS, HELD_OUT = 5, 1
HEAD = 100_000
VOCABULARY = 2000
CLASSES = 24
HIDDEN = 24
WINDOW = 24
TEACH = 800
STREAMS = 48
EPOCHS = 2
GROWTH = 8
ROUNDS = 3
WIDE = 256  # streams of a task
CHUNK = 1_000_000  # tokens that a task holds at a time
BLOCK = 4096  # entries of the network that are averaged together
GROUP = 768  # documents in a slice; lanes of documents that are scored side by side
ROWS = 2048  # states whose class chances are worked out together
SIDE = 4_000_000  # tokens that wait to be scored side by side; a slice of GROUP documents may go beyond
SLICES = 12  # slices that wait, at most
HELD = 64_000_000  # bytes of words that a task counts at a time; a slice may go beyond
SHORT = 12  # rows of a stretch that are added up along with other stretches

END, OTHER = 0, 1


def words(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def cut(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """The words of many texts, as ``words`` gives them, and the number of words of each text."""
    lists = pc.ascii_split_whitespace(pc.ascii_lower(pc.fill_null(texts, "")))
    flat = lists.flatten()
    real = pc.greater(pc.binary_length(flat), 0)  # space at either end of a text leaves an empty word
    ends = np.concatenate([[0], np.cumsum(real.to_numpy(zero_copy_only=False))])
    bounds = np.concatenate([[0], np.cumsum(pc.list_value_length(lists).to_numpy(zero_copy_only=False))])
    return flat.filter(real).cast(pa.binary()), np.diff(ends[bounds])


def _sigmoid(x: np.ndarray) -> np.ndarray:
    np.negative(x, out=x)
    np.exp(x, out=x)
    x += 1
    np.reciprocal(x, out=x)
    return x


def _bounded(states: np.ndarray, weights: np.ndarray, bias: np.ndarray) -> bool:
    """Whether no score can leave the range of a 32-bit exponential; then the largest need not be taken off."""
    reach = max(1.0, float(np.abs(states).max(initial=0)))
    return float(np.abs(bias).max(initial=0)) + reach * float(np.abs(weights).sum(axis=0).max(initial=0)) < 60


def _with_one(states: np.ndarray) -> np.ndarray:
    """The states and a column of ones, which meets the bias in a product."""
    return np.concatenate([states, np.ones((len(states), 1), dtype=states.dtype)], axis=1)


def _scores(states: np.ndarray, weights: np.ndarray, bounded: bool) -> np.ndarray:
    """Less the largest of each row, unless they are bounded.  The last column of the states is one, the last row of
    the weights the bias."""
    out = states @ weights
    if not bounded:
        out -= out.max(axis=1, keepdims=True)
    return out


def _sums(rows: np.ndarray) -> np.ndarray:
    return rows @ np.ones(rows.shape[1], dtype=rows.dtype)


def _log_softmax_at(states: np.ndarray, weights: np.ndarray, picked: np.ndarray, bounded: bool) -> np.ndarray:
    out = _scores(states, weights, bounded)
    mine = out[np.arange(len(picked)), picked]
    np.exp(out, out=out)
    return mine - np.log(_sums(out))


def _softmax_gradient(
    states: np.ndarray, weights: np.ndarray, picked: np.ndarray, bounded: bool
) -> tuple[np.ndarray, np.ndarray]:
    """Of minus the log chances of ``picked``, by weights with bias and by states.  The narrow states are divided by the sums of
    the exponentials, instead of the wide chances."""
    out = _scores(states, weights, bounded)
    np.exp(out, out=out)
    sums = _sums(out)
    out[np.arange(len(picked)), picked] -= sums
    part = (1 / sums)[:, None]
    by_states = out @ weights[:-1].T
    by_states *= part
    return (states * part).T @ out, by_states


def _order(keys: np.ndarray, count: int) -> np.ndarray:
    """A stable order of keys below ``count``; short integers are sorted digit by digit."""
    return np.argsort(keys.astype(np.uint16) if count <= 1 << 16 else keys, kind="stable")


def _stretch_sums(rows: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Sums of the stretches of rows that begin at ``starts``, each of one row or more."""
    sizes = np.diff(starts, append=len(rows))
    out = rows[starts]
    for i in np.flatnonzero(sizes > SHORT):
        out[i] = np.ones(sizes[i], dtype=rows.dtype) @ rows[starts[i] : starts[i] + sizes[i]]
    few = np.flatnonzero((sizes > 1) & (sizes <= SHORT))
    for k in range(1, SHORT):
        few = few[sizes[few] > k]
        out[few] += rows[starts[few] + k]
    return out


def _lanes(sizes: list[int], most: int) -> list[list[int]]:
    """Documents dealt into ``most`` lanes at most, the longest first, each to the shortest lane; longest lane first."""
    lanes = [(0, i, []) for i in range(min(most, len(sizes)))]
    for i in sorted(range(len(sizes)), key=lambda i: -sizes[i]):
        length, k, lane = lanes[0]
        lane.append(i)
        heapq.heapreplace(lanes, (length + sizes[i], k, lane))
    return [lane for *_, lane in sorted(lanes, key=lambda x: (-x[0], x[1]))]


def _enter(by_gate: np.ndarray, tokens: np.ndarray) -> np.ndarray:
    """What the tokens add to each gate."""
    n = by_gate.shape[1]
    at = tokens + n * np.arange(3).reshape(3, *[1] * tokens.ndim)
    return by_gate.reshape(3 * n, -1).take(at, axis=0)


def _turn(x: np.ndarray, u: np.ndarray, h: np.ndarray) -> np.ndarray:
    """The next state.  x and u: what token and state add to the three gates, 3 x rows x hidden.  x becomes the
    update gate, the reset gate and the candidate; u[2] becomes the reset part of the candidate."""
    gates = x[:2]
    gates += u[:2]
    _sigmoid(gates)
    u[2] *= x[1]
    x[2] += u[2]
    x[2] *= 2
    _sigmoid(x[2])  # tanh by the cheaper exponential
    x[2] *= 2
    x[2] -= 1
    out = h - x[2]
    out *= x[0]
    out += x[2]
    return out


@dataclass
class Network:
    enter: np.ndarray  # tokens x 3 hidden: what a token adds to the gates
    back: np.ndarray  # hidden x 3 hidden
    to_class: np.ndarray
    class_bias: np.ndarray
    to_word: np.ndarray  # hidden x tokens
    word_bias: np.ndarray
    starts: np.ndarray  # tokens are ordered by class: class c is starts[c] : starts[c + 1]
    class_of: np.ndarray

    @staticmethod
    def fresh(masses: np.ndarray, *, classes: int = CLASSES, hidden: int = HIDDEN, seed: int = 5) -> Network:
        """masses: of the tokens, in token order; classes are bins of equal mass along that order."""
        rng = np.random.default_rng(seed)
        n = len(masses)
        mass = masses / masses.sum()
        place = np.cumsum(mass) - mass / 2
        class_of = np.minimum((place * classes).astype(np.int64), classes - 1)
        class_of = np.unique(class_of, return_inverse=True)[1]  # without empty classes
        count = int(class_of.max()) + 1
        starts = np.searchsorted(class_of, np.arange(count + 1))
        by_class = np.add.reduceat(mass, starts[:-1])
        draw = lambda *s: (rng.standard_normal(s) / np.sqrt(hidden)).astype(np.float32)
        return Network(
            0.5 * draw(n, 3 * hidden), draw(hidden, 3 * hidden), 0.1 * draw(hidden, count),
            np.log(by_class).astype(np.float32), 0.1 * draw(hidden, n),
            np.log(mass / by_class[class_of]).astype(np.float32), starts, class_of,
        )

    def params(self) -> list[np.ndarray]:
        return [self.enter, self.back, self.to_class, self.class_bias, self.to_word, self.word_bias]

    def by_gate(self) -> tuple[np.ndarray, np.ndarray]:
        """``enter`` and ``back`` with the three gates apart: 3 x tokens x hidden, 3 x hidden x hidden."""
        n = self.back.shape[0]
        return tuple(np.ascontiguousarray(p.reshape(-1, 3, n).transpose(1, 0, 2)) for p in (self.enter, self.back))

    def _output(self) -> list[tuple[np.ndarray, np.ndarray]]:
        return [(self.to_class, self.class_bias), (self.to_word, self.word_bias)]

    def step(self, token: np.ndarray, h: np.ndarray) -> np.ndarray:
        enter, back = self.by_gate()
        return _turn(_enter(enter, token), h @ back, h)

    def _by_class(self, cls: np.ndarray):
        """The order of tokens by class, and (class's first word, its end, rows in that order) where it has words to tell."""
        order = _order(cls, len(self.starts))
        bounds = np.searchsorted(cls[order], np.arange(len(self.starts)))
        ends = zip(self.starts[:-1], self.starts[1:], bounds[:-1], bounds[1:])
        return order, [(a, b, slice(lo, hi)) for a, b, lo, hi in ends if b - a > 1 and hi > lo]

    def log_chances(self, states: np.ndarray, targets: np.ndarray) -> np.ndarray:
        """Natural log of the chance of each target after each state."""
        cls = self.class_of[targets]
        out = np.empty(len(targets), dtype=states.dtype)
        in_class, in_words = (_bounded(states, w, b) for w, b in self._output())
        to_class, to_word = (np.vstack(x) for x in self._output())
        states = _with_one(states)
        for at in range(0, len(targets), ROWS):
            part = slice(at, at + ROWS)
            out[part] = _log_softmax_at(states[part], to_class, cls[part], in_class)
        order, classes = self._by_class(cls)
        states, targets, within = states.take(order, axis=0), targets[order], np.zeros(len(targets), dtype=states.dtype)
        for a, b, rows in classes:
            within[rows] = _log_softmax_at(states[rows], to_word[:, a:b], targets[rows] - a, in_words)
        out[order] += within
        return out

    def score(self, docs: list[np.ndarray]) -> np.ndarray:
        """Natural log chance of each document (token ids with the end token last and nowhere else).  Lanes of documents are read
        side by side; after an end token a lane goes on with its next document, from the state zero."""
        out = np.zeros(len(docs))
        if not docs:
            return out
        lanes = _lanes([len(doc) for doc in docs], GROUP)
        picked = [i for lane in lanes for i in lane]
        flat = np.concatenate([docs[i] for i in picked])
        doc_sizes = np.array([len(docs[i]) for i in picked])
        sizes = np.array([sum(len(docs[i]) for i in lane) for lane in lanes])
        firsts, gains = np.cumsum(sizes) - sizes, np.empty(len(flat))
        enter, back = self.by_gate()
        h = np.zeros((len(lanes), self.back.shape[0]), dtype=np.float32)
        last = np.full(len(lanes), END, dtype=np.int64)
        for t0 in range(0, int(sizes[0]), WINDOW):
            live = int(np.searchsorted(-sizes, -t0, side="left"))  # sizes descend: those beyond t0
            h, last = h[:live], last[:live]
            width = min(WINDOW, int(sizes[0]) - t0)
            places = t0 + np.arange(width)[:, None]
            real = places < sizes[None, :live]
            at = firsts[None, :live] + np.minimum(places, sizes[None, :live] - 1)
            block = flat[at]
            states = np.empty((width, live, h.shape[1]), dtype=np.float32)
            for t in range(width):
                h[last == END] = 0
                h = states[t] = _turn(_enter(enter, last), h @ back, h)
                last = block[t]
            gains[at[real]] = self.log_chances(states[real], block[real])
        out[picked] = np.add.reduceat(gains, np.cumsum(doc_sizes) - doc_sizes)
        return out

    def learn(
        self,
        tokens: np.ndarray,
        *,
        epochs: int = EPOCHS,
        streams: int = STREAMS,
        rate: float = 0.01,
        moments: Moments | None = None,
        measure: bool = True,
    ) -> list[float]:
        """Truncated backpropagation over the token sequence cut into parallel streams; mean loss per epoch.
        ``moments`` carries the optimiser on from an earlier call; tokens left over by the cut form one more stream."""
        n = self.back.shape[0]
        if not len(tokens):
            return []
        streams = min(streams, len(tokens))
        length = len(tokens) // streams
        cut = tokens[: length * streams].reshape(streams, length)
        rest = tokens[length * streams :].reshape(1, -1)
        moments = moments or Moments.fresh(self)
        losses = []
        for _ in range(epochs):
            total = 0.0
            for part in (rest, cut):
                h = np.zeros((len(part), n), dtype=np.float32)
                last = np.full(len(part), END, dtype=np.int64)
                for t0 in range(0, part.shape[1], WINDOW):
                    h, last, gain = self._window(part[:, t0 : t0 + WINDOW], h, last, rate, moments, measure)
                    total -= gain
            losses.append(total / len(tokens))
        return losses

    def _window(self, block, h, last, rate, moments, measure):
        n, (streams, width) = h.shape[1], block.shape
        params = self.params()
        read = np.vstack([last, block[:, :-1].T])
        enter, back = self.by_gate()
        x = _enter(enter, read)  # gate, time, stream, hidden
        befores, resets = np.empty((2, width, streams, n), dtype=h.dtype)
        states = np.empty_like(befores)
        for t in range(width):
            befores[t] = h
            u = h @ back
            h = states[t] = _turn(x[:, t], u, h)
            resets[t] = u[2]
        update, reset, new = x
        states, targets = states.reshape(-1, n), block.T.reshape(-1)
        m = len(targets)
        gain = float(self.log_chances(states, targets).sum()) if measure else 0.0
        grads = [None, *[np.zeros_like(p) for p in params[1:]]]
        d_states = self._output_gradient(states, targets, grads).reshape(width, streams, n)
        # what one unit of the state's gradient gives to candidate and update gate, and the candidate's to the reset gate
        to_new = (1 - update) * (1 - new * new)
        to_update = (befores - new) * update * (1 - update)
        to_reset = resets * (1 - reset)
        turned = np.empty((width, streams, 3 * n), dtype=h.dtype)
        d_new, d_h, transposed = to_new, np.zeros_like(h), np.ascontiguousarray(self.back.T)
        for t in range(width - 1, -1, -1):
            d_h += d_states[t]
            d_new[t] *= d_h
            np.multiply(d_h, to_update[t], out=turned[t, :, :n])
            np.multiply(d_new[t], to_reset[t], out=turned[t, :, n : 2 * n])
            np.multiply(d_new[t], reset[t], out=turned[t, :, 2 * n :])
            d_h *= update[t]
            d_h += turned[t] @ transposed
        grads[1] += befores.reshape(m, n).T @ turned.reshape(m, -1)
        turned[:, :, 2 * n :] = d_new  # a token's own part does not pass the reset gate
        read = read.reshape(-1)
        order = _order(read, len(self.enter))
        read = read[order]
        starts = np.flatnonzero(np.diff(read, prepend=-1))
        ids = read[starts]
        grads[0] = _stretch_sums(turned.reshape(m, -1).take(order, axis=0), starts)
        moments.move(params, grads, ids, m, rate)
        return h, block[:, -1], gain

    def _output_gradient(self, states, targets, grads) -> np.ndarray:
        cls = self.class_of[targets]
        d = np.empty_like(states)
        in_class, in_words = (_bounded(states, w, b) for w, b in self._output())
        to_class, to_word = (np.vstack(x) for x in self._output())
        states = _with_one(states)
        for at in range(0, len(targets), ROWS):
            part = slice(at, at + ROWS)
            by_weights, d[part] = _softmax_gradient(states[part], to_class, cls[part], in_class)
            grads[2] += by_weights[:-1]
            grads[3] += by_weights[-1]
        order, classes = self._by_class(cls)
        states, targets, within = states.take(order, axis=0), targets[order], np.zeros_like(d)
        for a, b, rows in classes:
            by_weights, within[rows] = _softmax_gradient(states[rows], to_word[:, a:b], targets[rows] - a, in_words)
            grads[4][:, a:b] += by_weights[:-1]
            grads[5][a:b] += by_weights[-1]
        d[order] += within
        return d


@dataclass
class Moments:
    """State of the optimiser."""

    first: list[np.ndarray]
    second: list[np.ndarray]
    turn: int = 0

    @staticmethod
    def fresh(network: Network) -> Moments:
        return Moments(*[[np.zeros_like(p) for p in network.params()] for _ in range(2)])

    def move(self, params: list[np.ndarray], grads: list[np.ndarray], read: np.ndarray, m: int, rate: float) -> None:
        """One step against the gradients of the summed loss of m tokens.  The first gradient has the rows of the
        tokens ``read`` alone; rows that were not read, and their moments, stay as they are."""
        self.turn += 1
        norm = np.sqrt(sum(float(np.vdot(g, g)) for g in grads)) / m
        scale = min(1.0, 1.0 / max(norm, 1e-9)) / m
        pace = rate * np.sqrt(1 - 0.99**self.turn) / (1 - 0.9**self.turn)
        for i, (p, g, a, b) in enumerate(zip(params, grads, self.first, self.second)):
            g *= 0.1 * scale  # its square has the 0.01 of the second moment
            if i == 0:
                a[read] = first = 0.9 * a[read] + g
                b[read] = second = 0.99 * b[read] + g * g
                p[read] -= pace * first / (np.sqrt(second) + 1e-7)
                continue
            a *= 0.9
            a += g
            g *= g
            b *= 0.99
            b += g
            np.sqrt(b, out=g)
            g += 1e-7
            np.divide(a, g, out=g)
            g *= pace
            p -= g


def _count(batches):
    """word, n: summed within the task, over a bounded number of bytes at a time."""
    held, size = [], 0

    def flush():
        if held:
            sums = pc.value_counts(pa.chunked_array(held))
            held.clear()
            for at in range(0, len(sums), 50_000):
                yield pa.RecordBatch.from_arrays(sums.slice(at, 50_000).flatten(), names=["word", "n"])

    for batch in batches:
        for at in range(0, batch.num_rows, GROUP):
            held.append(cut(batch.column(0).slice(at, GROUP))[0])
            size += held[-1].nbytes
            if size >= HELD:
                yield from flush()
                size = 0
    yield from flush()


@dataclass
class Trained:
    """All that scoring needs besides the counts of rare words."""

    network: Network
    tokens: dict[bytes, int]  # vocabulary
    head: pa.Array  # the most frequent words, by rank; the vocabulary comes first
    logs: np.ndarray  # of the head words: log10(c + 0.5)
    ends: int  # training rows
    total: int  # N
    distinct: int  # V
    other_mass: float  # of all words outside the vocabulary, and one unseen word

    def ids(self, found: list[bytes]) -> np.ndarray:
        get = self.tokens.get
        return np.array([get(w, OTHER) for w in found] + [END], dtype=np.int64)

    def ranks(self, found: pa.Array, limit: int) -> np.ndarray:
        """Places of the words among the ``limit`` most frequent ones; -1 outside."""
        return pc.fill_null(pc.index_in(found, self.head.slice(0, limit)), -1).to_numpy(zero_copy_only=False)


def fold(key: str):
    return F.coalesce(F.pmod(F.crc32(F.col(key).cast("string").cast("binary")), F.lit(FOLDS)), F.lit(-1))


def most_frequent(counts: DataFrame, limit: int) -> DataFrame:
    """The words of the highest counts, ``limit`` at most: all above a count that a histogram of fine count
    bins gives, so tasks send only words that belong to the result."""
    step = F.floor(F.log(F.col("n").cast("double")) * 200).cast("int")
    bins = counts.groupBy(step.alias("bin")).agg(F.count(F.lit(1)).alias("k")).collect()  # a few thousand bins
    kept, cut = 0, None
    for b in sorted(bins, key=lambda b: -b.bin):
        if kept + b.k > limit:
            break
        kept, cut = kept + b.k, b.bin
    return counts.where(step >= cut) if cut is not None else counts.limit(0)


def train(plain: DataFrame, *, teach: int = TEACH, head: int = HEAD, vocabulary: int | None = None) -> tuple[Trained, DataFrame]:
    """The trained model, and the table word, n of all training counts."""
    rows = plain.where(fold("doc_id") != HELD_OUT)
    counts = settle(
        rows.select("text").mapInArrow(tidied(_count), "word binary, n long").groupBy("word").agg(F.sum("n").alias("n")),
        name="counts",
    )
    sums = counts.agg(F.sum("n"), F.count(F.lit(1))).first()
    ends = rows.count()
    total, distinct = (sums[0] or 0) + ends, sums[1] + (1 if ends else 0)
    top = [(bytes(r.word), r.n) for r in most_frequent(counts, head).collect()]
    top.sort(key=lambda x: (-x[1], x[0]))
    if vocabulary is None:
        vocabulary = max(VOCABULARY, int(GROWTH * np.sqrt(ends)))
    known = top[:vocabulary]
    other = (sums[0] or 0) - sum(n for _, n in known) + 0.5 * (sums[1] - len(known)) + 0.5
    masses = np.array([ends + 0.5, other] + [n + 0.5 for _, n in known])
    by_mass = np.concatenate([[END, OTHER], np.argsort(-masses[2:], kind="stable") + 2])
    network = Network.fresh(masses[by_mass], classes=max(CLASSES, int(np.sqrt(len(known)))))
    ids = {w: i + 2 for i, (w, _) in enumerate(known)}
    trained = Trained(
        network, ids, pa.array([w for w, _ in top], pa.binary()), np.log10(np.array([n for _, n in top]) + 0.5),
        ends, total, distinct, float(other),
    )
    order = F.xxhash64("doc_id").alias("h")
    few = rows.select(order, "doc_id").distinct().orderBy("h", "doc_id").limit(teach).collect()  # ids only
    chosen = plain.sparkSession.createDataFrame([(r.doc_id,) for r in few], "id long")
    picked = (
        rows.join(F.broadcast(chosen), F.col("doc_id").eqNullSafe(F.col("id")), "left_semi")
        .select(order, "doc_id", "text").orderBy("h", "doc_id", "text").limit(teach).collect()
    )
    if picked:
        network.learn(np.concatenate([trained.ids(words(r.text)) for r in picked]), measure=False)
    for k in range(ROUNDS):
        learn_round(rows, trained, k)
    return trained, counts


def learn_round(rows: DataFrame, trained: Trained, k: int, rounds: int = ROUNDS) -> int:
    """Move the network over all rows of round k: a copy per task, then the mean of the copies by their
    tokens.  The number of tokens learned from."""
    shared = rows.sparkSession.sparkContext.broadcast(trained)
    rate = 0.01 / 2**k

    def move(batches):
        one_thread()
        hold_memory()
        model = shared.value
        network, held, size, done = copy.deepcopy(model.network), [], 0, 0
        moments = Moments.fresh(network)

        def learn():
            tokens = np.concatenate(held)
            wide = max(8, min(WIDE, len(tokens) // (40 * WINDOW)))  # some tens of steps also on few tokens
            network.learn(tokens, epochs=1, streams=wide, rate=rate, moments=moments, measure=False)
            return len(tokens)

        for batch in batches:
            for at in range(0, batch.num_rows, GROUP):
                found, sizes = cut(batch.column(0).slice(at, GROUP))
                tokens = model.ranks(found, len(model.tokens)) + 2  # OTHER outside the vocabulary
                held.append(np.insert(tokens, np.cumsum(sizes), END).astype(np.int32))
                size += len(held[-1])
                if size >= CHUNK:
                    done, size = done + learn(), 0
                    held.clear()
        if held:
            done += learn()
        if done:
            flat = np.concatenate([p.reshape(-1) for p in network.params()])
            parts = [flat[at : at + BLOCK].tobytes() for at in range(0, len(flat), BLOCK)]
            task = TaskContext.get().partitionId()
            for at in range(0, len(parts), 100):
                some = parts[at : at + 100]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(range(at, at + len(some)), pa.int32()), pa.array([task] * len(some), pa.int32()),
                     pa.array([done] * len(some), pa.int64()), pa.array(some, pa.binary())],
                    names=["block", "task", "n", "entries"],
                )

    def mean(copies: pa.Table) -> pa.Table:
        copies = copies.sort_by("task")
        n = np.array(copies["n"].to_pylist(), dtype=float)
        total = 0.0
        for weight, entries in zip(n / n.sum(), copies["entries"]):
            total = total + weight * np.frombuffer(entries.as_py(), dtype=np.float32)
        return pa.table({
            "block": copies["block"].slice(0, 1), "n": pa.array([int(n.sum())], pa.int64()),
            "entries": pa.array([total.astype(np.float32).tobytes()], pa.binary()),
        })

    turn = F.pmod(F.xxhash64("doc_id", "text"), F.lit(rounds))
    copies = settle(
        rows.where(turn == k).select("text").mapInArrow(tidied(move), "block int, task int, n long, entries binary"), name="copies"
    )
    blocks = copies.groupBy("block").applyInArrow(mean, "block int, n long, entries binary").collect()
    shared.unpersist()
    if not blocks:
        return 0
    flat = np.frombuffer(b"".join(bytes(r.entries) for r in sorted(blocks, key=lambda r: r.block)), dtype=np.float32)
    at = 0
    for p in trained.network.params():
        p[...] = flat[at : at + p.size].reshape(p.shape)
        at += p.size
    return blocks[0].n


def _row_hash(doc_id, text: str | None) -> int:
    raw = f"{doc_id}:{text or ''}".encode("utf-8", "surrogatepass")
    return xxhash.xxh64_intdigest(raw) - (1 << 63)


def _tails(words: pa.DictionaryArray, rows: np.ndarray, count: int) -> tuple[pa.Array, pa.Array]:
    """Per row its distinct words and how often each stands there, then a null word, once."""
    kinds = max(1, len(words.dictionary))
    pairs, times = np.unique(rows * kinds + words.indices.to_numpy(), return_counts=True)
    row, place = np.divmod(pairs, kinds)
    ends = np.searchsorted(row, np.arange(1, count + 1))
    place, times = np.insert(place, ends, -1), np.insert(times, ends, 1)
    offsets = pa.array(np.concatenate([[0], ends + np.arange(1, count + 1)]), pa.int32())
    rare = words.dictionary.take(pa.array(place, mask=place < 0))
    return pa.ListArray.from_arrays(offsets, rare), pa.ListArray.from_arrays(offsets, pa.array(times, pa.int64()))


def score(docs: DataFrame, *, key: str = "doc_id", text: str = "text", **bounds) -> DataFrame:
    """doc_id, n_tokens, n_known, train_tokens, base_score, score: one row per row of ``docs``."""
    plain = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
    trained, counts = train(plain, **bounds)
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(trained)  # its size is bounded by head and vocabulary

    def near(batches):
        """Per row, what the head words and the model give."""
        one_thread()
        hold_memory()
        model = shared.value
        log_end = float(np.log10(model.ends + 0.5))
        held, parts, size = [], [], 0

        def flush():
            natural = model.network.score(parts) / np.log(10)
            parts.clear()
            for columns in held:
                mine, natural = natural[: len(columns[0])], natural[len(columns[0]) :]
                yield pa.RecordBatch.from_arrays([*columns, pa.array(mine, pa.float64())], names=[*near_names, "model"])
            held.clear()

        for batch in batches:
            for at in range(0, batch.num_rows, GROUP):
                ids, texts = (batch.column(i).slice(at, GROUP) for i in (0, 1))
                found, sizes = cut(texts)
                ranks = model.ranks(found, len(model.head))
                code = np.where(ranks < len(model.tokens), ranks + 2, OTHER).astype(np.int32)
                rows, rare, others = np.repeat(np.arange(len(sizes)), sizes), ranks < 0, code == OTHER
                tail = found.filter(pa.array(rare)).dictionary_encode()
                total = lambda x: np.bincount(rows, x, minlength=len(sizes))
                base = total(logs[ranks])
                keys = [_row_hash(*x) for x in zip(ids.to_pylist(), texts.to_pylist())]
                columns = [
                    ids, keys, sizes + 1, total(~rare).astype(np.int64) + (1 if model.ends else 0), base + log_end,
                    base - total(model_logs[code]), total(others).astype(np.int64),
                ]
                columns = [c if c is ids else pa.array(c, t) for c, t in zip(columns, near_types)]
                held.append([*columns, *_tails(tail, rows[rare], len(sizes))])
                parts += np.split(np.insert(code, np.cumsum(sizes), END), np.cumsum(sizes + 1)[:-1])
                size += len(code)
                if size >= SIDE or len(held) == SLICES:
                    yield from flush()
                    size = 0
        yield from flush()

    logs = np.append(trained.logs, 0)  # rank -1 adds nothing
    model_logs = np.concatenate([[0, 0], trained.logs[: len(trained.tokens)]])
    near_names = ["doc_id", "h", "n_tokens", "known", "base", "other_logs", "others", "rare", "times"]
    near_types = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.int64()]

    # words outside the head, and a null word per row of the input
    seen = settle(
        plain.mapInArrow(
            tidied(near),
            "doc_id long, h long, n_tokens long, known long, base double, other_logs double, others long, rare array<binary>, times array<long>, model double",
        ),
        name="scored", codec="zstd",
    )
    here = seen.drop("rare", "times")
    there = seen.select("doc_id", "h", F.explode(F.arrays_zip("rare", "times")).alias("x")).select("doc_id", "h", F.col("x.rare").alias("word"), F.col("x.times").alias("n"))
    times = F.when(F.col("word").isNull(), F.col("n")).otherwise(0)
    log = F.col("n") * F.log10(F.coalesce(F.col("c"), F.lit(0)) + 0.5)
    tails = (
        there.join(counts.select("word", F.col("n").alias("c")), "word", "left")
        .groupBy(F.col("doc_id").alias("tail_id"), F.col("h").alias("tail_h"))
        .agg(
            F.sum(times).alias("copies"),
            F.sum(F.when(F.col("word").isNull(), 0.0).otherwise(log)).alias("tail_logs"),
            F.sum(F.when(F.col("c").isNull(), 0).otherwise(F.col("n"))).alias("tail_known"),
        )
    )
    joined = here.join(tails, F.col("doc_id").eqNullSafe(F.col("tail_id")) & (F.col("h") == F.col("tail_h")))
    tail_logs = F.col("tail_logs") / F.col("copies")
    weight = float(np.log10(trained.total + 0.5 * (trained.distinct + 1)))
    share = float(np.log10(trained.other_mass))
    return joined.select(
        "doc_id",
        "n_tokens",
        (F.col("known") + (F.col("tail_known") / F.col("copies")).cast("long")).alias("n_known"),
        F.lit(trained.total).cast("long").alias("train_tokens"),
        (F.col("base") + tail_logs - F.col("n_tokens") * weight).alias("base_score"),
        (F.col("model") + F.col("other_logs") + tail_logs - F.col("others") * share).alias("score"),
    )


def op8_recurrent_lm(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return score(docs).select("doc_id", (fold("doc_id") == HELD_OUT).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
