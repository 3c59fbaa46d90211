"""Scoring by a gated recurrent language model in numpy, beside an exact unigram base.

Tokens are words (A-Z folded) and one end mark a text. Words are ranked by their exact counts in all training rows; the model knows the VOCABULARY most
frequent, its softmax is factored: first a class (ranks in blocks of CLASS words), then the word within it. Any other
word is the unknown word times its smoothed share among unknown words, so that the model is a distribution over all
texts, like the base. Training starts from the counts and goes over every token of all training rows ROUNDS times: a task's texts are laid end to
end, about TOGETHER bytes at once, and dealt to lanes that are read side by side in windows of WINDOW tokens. A window begins with the state that the one before it ended with,
back-propagation ends at the window, and a text's first token finds an empty state (so does a lane's first, which may be amid a text). Each task updates its own copy,
and the copies are averaged by their tokens, in two levels. Scoring runs over whole texts in windows, the state being carried from one to the next.

Counts are exact. The COMMON most frequent words are counted before; all other words are dealt by hash, where a
word's rows meet, get its training count and send each document its sum: hot words never reach that shuffle (none there holds more than one in COMMON
of all tokens). Words are told apart by 64-bit hashes.

Defined results: null, empty or blank text is one end mark; equal rows score alike; with no training rows all counts are 0
and the model stays at its start; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_remainder, cut, sliced, table, word_hashes

HELD_OUT = 10
COMMON = 65_536
VOCABULARY = 2_048
CLASS = 32
HIDDEN = 16
WINDOW = 32
ROUNDS = 1
#: Lanes side by side, at most, and tokens of a lane, at least.
LANES = 1_024
LANE = 2_048
RATE = 0.15
CLIP = 1.0
CHUNK = 1 << 16
SPREAD = 16
#: Bytes of text that are learned or scored together, and tokens whose states are held before they are scored.
TOGETHER = 16 << 20
HELD = 1 << 15
END = np.uint64(0x5851F42D4C957F2D)
ADD = 0.1


class Words:
    """Ids of words: 0 the end mark, 1 unknown to the model but counted as rare, the model's words, then other common ones."""

    SLOTS = 21

    def __init__(self, ranked: np.ndarray):
        self.ranked = ranked
        self.slots = np.full(1 << self.SLOTS, -1, np.int32)
        self.slots[self._slot(ranked)] = np.arange(len(ranked), dtype=np.int32)
        # words that lost their slot to another
        lost = np.flatnonzero(self.slots[self._slot(ranked)] != np.arange(len(ranked)))
        self.lost = lost[np.argsort(ranked[lost])]
        self.known = min(len(ranked) + 2, VOCABULARY)
        self.total = len(ranked) + 2

    def _slot(self, hashes: np.ndarray) -> np.ndarray:
        return (hashes >> np.uint64(64 - self.SLOTS)).astype(np.int64)

    def of(self, hashes: np.ndarray) -> np.ndarray:
        if not len(self.ranked):
            return np.ones(len(hashes), np.int32)
        at = self.slots[self._slot(hashes)]
        here = (self.ranked[at] == hashes) & (at >= 0)
        out = np.where(here, at + np.int32(2), np.int32(1))
        if len(self.lost):
            open_ = np.flatnonzero((at >= 0) & ~here)
            keys = self.ranked[self.lost]
            k = np.minimum(np.searchsorted(keys, hashes[open_]), len(keys) - 1)
            hit = keys[k] == hashes[open_]
            out[open_[hit]] = self.lost[k[hit]] + 2
        return out

    def texts(self, column: pa.Array):
        """(ids of all tokens, hashes, offsets): each text's words and its end mark."""
        hashes, firsts = word_hashes(column)
        n = np.diff(firsts) + 1
        offsets = np.concatenate([[0], np.cumsum(n)])
        every = np.full(offsets[-1], END, np.uint64)
        inside = np.ones(offsets[-1], bool)
        inside[offsets[1:] - 1] = False
        every[inside] = hashes
        ids = np.zeros(offsets[-1], np.int32)
        ids[inside] = self.of(hashes)
        return ids, every, offsets


def shapes(classes: int) -> list[tuple[str, tuple]]:
    v = classes * CLASS
    return [("x", (v, 3 * HIDDEN)), ("u", (HIDDEN, 3 * HIDDEN)), ("c", (HIDDEN, classes)), ("cb", (classes,)), ("w", (classes, HIDDEN, CLASS)), ("wb", (classes, CLASS))]


def unpack(flat: np.ndarray, classes: int) -> dict[str, np.ndarray]:
    out, at = {}, 0
    for name, shape in shapes(classes):
        size = math.prod(shape)
        out[name] = flat[at : at + size].reshape(shape)
        at += size
    return out


def start(counts: np.ndarray, classes: int) -> np.ndarray:
    """Small random weights; biases at the log frequencies of counts."""
    rng = np.random.default_rng(17)
    flat = (rng.standard_normal(sum(math.prod(s) for _, s in shapes(classes))) * 0.08).astype(np.float32)
    p = unpack(flat, classes)
    full = np.full(classes * CLASS, 1e-30)
    full[: len(counts)] = counts + 0.5
    p["cb"][:] = np.log(full.reshape(classes, CLASS).sum(1))
    p["wb"][:] = np.log(full.reshape(classes, CLASS))
    return flat


def sigmoid(a: np.ndarray) -> np.ndarray:
    return np.float32(1) / (np.float32(1) + np.exp(-a))


def step(p: dict, tokens: np.ndarray, h: np.ndarray, keep: list | None = None) -> np.ndarray:
    a, g = p["x"][tokens], h @ p["u"]
    gates = sigmoid(a[:, : 2 * HIDDEN] + g[:, : 2 * HIDDEN])
    z, r = gates[:, :HIDDEN], gates[:, HIDDEN:]
    c = np.tanh(a[:, 2 * HIDDEN :] + r * g[:, 2 * HIDDEN :])
    if keep is not None:
        keep.append((tokens, h, z, r, c, g[:, 2 * HIDDEN :]))
    return z * h + (1 - z) * c


def softmax(logits: np.ndarray, target: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(log of the targets' probabilities, probabilities)."""
    e = np.exp(logits - logits.max(1, keepdims=True))
    e /= e.sum(1, keepdims=True)
    return np.log(np.maximum(e[np.arange(len(e)), target], 1e-30)), e


def predict(p: dict, states: np.ndarray, targets: np.ndarray, grad: dict | None = None):
    """Log probabilities of the targets; with grad, also the states' gradient (of minus their sum)."""
    kind, inside = targets // CLASS, targets % CLASS
    logs, e = softmax(states @ p["c"] + p["cb"], kind)
    if grad is not None:
        e[np.arange(len(e)), kind] -= 1
        grad["c"] += states.T @ e
        grad["cb"] += e.sum(0)
        ds = e @ p["c"].T
    order = np.argsort(kind, kind="stable")
    edges = np.searchsorted(kind[order], np.arange(p["cb"].size + 1))
    for k in np.flatnonzero(np.diff(edges)):
        at = order[edges[k] : edges[k + 1]]
        more, e = softmax(states[at] @ p["w"][k] + p["wb"][k], inside[at])
        logs[at] += more
        if grad is not None:
            e[np.arange(len(e)), inside[at]] -= 1
            grad["w"][k] += states[at].T @ e
            grad["wb"][k] += e.sum(0)
            ds[at] += e @ p["w"][k].T
    return logs if grad is None else (logs, ds)


def learn(flat: np.ndarray, power: np.ndarray, classes: int, inputs: np.ndarray, targets: np.ndarray, h: np.ndarray | None = None) -> np.ndarray:
    """One update from windows (lane, time) that begin with the states h; gives their last states. -1 in targets marks what isn't there. An end
    mark as input begins a text, with an empty state. Back-propagation ends at the window."""
    p, grad_flat = unpack(flat, classes), np.zeros_like(flat)
    grad = unpack(grad_flat, classes)
    kept: list = []
    h = np.zeros((len(inputs), HIDDEN), np.float32) if h is None else h
    goes_on = (inputs != 0).astype(np.float32)[:, :, None]
    states = np.empty((inputs.shape[1], len(inputs), HIDDEN), np.float32)
    for t in range(inputs.shape[1]):
        h = states[t] = step(p, inputs[:, t], h * goes_on[:, t], kept)
    there = targets.T >= 0
    _, ds = predict(p, states[there], targets.T[there], grad)
    dstates = np.zeros_like(states)
    dstates[there] = ds
    last, dh = h, np.zeros_like(h)
    das, toks = [], []
    for t in range(inputs.shape[1] - 1, -1, -1):
        tokens, before, z, r, c, gc = kept[t]
        dh = dh + dstates[t]
        dz, dc = dh * (before - c) * z * (1 - z), dh * (1 - z) * (1 - c * c)
        dr = dc * gc * r * (1 - r)
        dg = np.concatenate([dz, dr, dc * r], axis=1)
        das.append(np.concatenate([dz, dr, dc], axis=1))
        toks.append(tokens)
        grad["u"] += before.T @ dg
        dh = (dh * z + dg @ p["u"].T) * goes_on[:, t]
    da, tok = np.concatenate(das), np.concatenate(toks)
    order = np.argsort(tok, kind="stable")
    first = np.flatnonzero(np.diff(tok[order], prepend=-1))
    grad["x"][tok[order][first]] += np.add.reduceat(da[order], first, axis=0)
    n = max(1, int(there.sum()))
    grad_flat *= np.float32(64 / n)
    norm = float(np.sqrt((grad_flat * grad_flat).sum()))
    if norm > CLIP * 64:
        grad_flat *= np.float32(CLIP * 64 / norm)
    power += grad_flat * grad_flat
    flat -= np.float32(RATE) * grad_flat / (np.sqrt(power) + np.float32(1e-3))
    return last


def lanes(ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(inputs, targets), a row for each lane, of texts laid end to end, each closed by its end mark (0). Lanes are filled up with targets -1."""
    rows = max(1, min(LANES, len(ids) // LANE))
    width = -(-len(ids) // rows)
    targets = np.full(rows * width, -1, np.int32)
    targets[: len(ids)] = ids
    inputs = np.zeros(rows * width, np.int32)
    inputs[1 : len(ids)] = ids[:-1]
    return inputs.reshape(rows, width), targets.reshape(rows, width)


def learn_texts(flat: np.ndarray, power: np.ndarray, classes: int, ids: np.ndarray) -> None:
    """Updates from every token of the texts, window by window, the states going on from one to the next."""
    inputs, targets = lanes(ids)
    h = None
    for t in range(0, inputs.shape[1], WINDOW):
        h = learn(flat, power, classes, inputs[:, t : t + WINDOW], targets[:, t : t + WINDOW], h)


def score_texts(p: dict, ids: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """log10 probability of each text's ids, its state carried across windows to its end."""
    n = np.diff(offsets)
    order = np.argsort(-n, kind="stable")
    sizes, begins = n[order], offsets[:-1][order]
    out = np.zeros(len(n))
    h, before = np.zeros((len(n), HIDDEN), np.float32), np.zeros(len(n), np.int32)
    t = 0
    while len(sizes) and t < sizes[0]:
        active = int(np.searchsorted(-sizes, -t, "left"))
        # the fewer texts are left, the longer the window: what is held stays about the same
        window = max(8, min(1024, HELD // active))
        grid = t + np.arange(window)
        t += window
        there = grid[None, :] < sizes[:active, None]
        tokens = np.where(there, ids[np.minimum(begins[:active, None] + grid, len(ids) - 1)], 0)
        h, last = h[:active], before[:active]
        states = np.empty((active, window, HIDDEN), np.float32)
        for k in range(window):
            h = states[:, k] = step(p, last, h)
            last = tokens[:, k]
        before = last
        logs = np.zeros(there.shape)
        logs[there] = predict(p, states[there], tokens[there])
        out[:active] += logs.sum(1)
    result = np.empty(len(n))
    result[order] = out / math.log(10)
    return result


def ranked_words(train: DataFrame, most: int = 1 << 20) -> tuple[np.ndarray, np.ndarray]:
    """The COMMON most frequent words of all training rows, as hashes, and their counts; ties by hash. Tasks add up before anything moves."""

    def merged(held):
        h, at = np.unique(np.concatenate([x for x, _ in held]), return_inverse=True)
        return h, np.bincount(at, np.concatenate([x for _, x in held]), len(h)).astype(np.int64)

    def run(batches):
        held, size = [], 0
        for batch in batches:
            for part in sliced(batch):
                held.append(np.unique(word_hashes(part.column(0))[0], return_counts=True))
                size += len(held[-1][0])
                if size > 2 * most:
                    held = [merged(held)]
                    size = len(held[0][0])
                    if size > most:
                        yield pa.RecordBatch.from_arrays([pa.array(held[0][0].view(np.int64)), pa.array(held[0][1])], names=["h", "n"])
                        held, size = [], 0
        if held:
            h, n = merged(held)
            yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n)], names=["h", "n"])

    counts = train.select("text").mapInArrow(run, "h long, n long").groupBy("h").agg(F.sum("n").alias("n"))
    # the words that are many enough are found by a histogram of the counts, so that not every partition sends COMMON of them to one task
    often = cut(counts.where("n > 1")).withColumn("bin", F.floor(F.log2("n") * 8))
    bins, total, least = often.groupBy("bin").agg(F.count(F.lit(1)).alias("words")).collect(), 0, None
    for r in sorted(bins, reverse=True):
        if total < COMMON:
            total, least = total + r["words"], r["bin"]
    few = counts if total < COMMON else often.where(F.col("bin") >= least)
    top = few.select("h", "n").orderBy(F.desc("n"), "h").limit(COMMON).toArrow()
    return top.column("h").to_numpy().view(np.uint64), top.column("n").to_numpy()


def summed(parts: DataFrame) -> dict[int, tuple[float, np.ndarray]]:
    """Rows (chunk, part, n, data) added by chunk, first in SPREAD parts each."""

    def add(keys, rows):
        data = [np.frombuffer(x, np.float64) for x in rows.column("data").to_pylist()]
        total = np.zeros_like(data[0])
        for d in data:
            total += d
        return pa.table({"chunk": [rows.column("chunk")[0].as_py()], "part": [0], "n": [float(np.sum(rows.column("n").to_numpy()))], "data": [total.tobytes()]}, schema=pa.schema([("chunk", pa.int32()), ("part", pa.int32()), ("n", pa.float64()), ("data", pa.binary())]))

    schema = "chunk int, part int, n double, data binary"
    for keys in (("chunk", "part"), ("chunk",)):
        parts = parts.groupBy(*keys).applyInArrow(add, schema)
    return {r["chunk"]: (r["n"], np.frombuffer(r["data"], np.float64)) for r in parts.collect()}


def train_round(train: DataFrame, sent) -> np.ndarray:
    """Averaged weights after one pass. sent: broadcast of (ranked words, weights, classes)."""

    def run(batches):
        ranked, flat, classes = sent.value
        words, flat = Words(ranked), flat.copy()
        power, seen = np.full_like(flat, 1e-2), 0
        for batch in batches:
            for part in sliced(batch, TOGETHER):
                ids = np.concatenate([words.texts(x.column(0))[0] for x in sliced(part)])
                learn_texts(flat, power, classes, np.where(ids < words.known, ids, 1))
                seen += len(ids)
        if not seen:
            return
        part = seen % SPREAD
        for i, a in enumerate(range(0, len(flat), CHUNK)):
            data = flat[a : a + CHUNK].astype(np.float64) * seen
            yield pa.RecordBatch.from_arrays([pa.array([i], pa.int32()), pa.array([part], pa.int32()), pa.array([float(seen)]), pa.array([data.tobytes()], pa.binary())], names=["chunk", "part", "n", "data"])

    total = summed(train.select("text").mapInArrow(run, "chunk int, part int, n double, data binary"))
    if not total:
        return sent.value[1]
    return np.concatenate([total[i][1] / total[i][0] for i in sorted(total)]).astype(np.float32)


def rare_words(docs: DataFrame, sent) -> DataFrame:
    """(key, rare, known, logs, copies): for each text's words outside the common ones, how many, how many with counts, and the sum of
    log10(count + ADD); a row with null key has the distinct counted words in known and their tokens in logs."""

    def spread(batches):
        words = Words(sent.value[0])
        for batch in batches:
            for part in sliced(batch):
                ids, hashes, offsets = words.texts(part.column(1))
                at = np.flatnonzero(ids == 1)
                row = np.searchsorted(offsets, at, "right") - 1
                keys, train = part.column(0).to_numpy(), np.asarray(part.column(2)).astype(bool)
                # each text also gives one row of no word, so that copies of a row can be counted
                h = np.concatenate([hashes[at], keys.view(np.uint64)])
                n = np.concatenate([np.ones(len(at), np.int32), np.zeros(len(keys), np.int32)])
                row = np.concatenate([row, np.arange(len(keys))])
                order = np.lexsort((h, row))
                h, n, row = h[order], n[order], row[order]
                first = np.flatnonzero(np.concatenate([[True], (h[1:] != h[:-1]) | (row[1:] != row[:-1]) | (n[1:] == 0) | (n[:-1] == 0)])) if len(h) else np.zeros(0, int)
                n = np.add.reduceat(n, first) if len(first) else n
                yield pa.RecordBatch.from_arrays([pa.array(h[first].view(np.int64)), pa.array(keys[row[first]]), pa.array(np.where(train[row[first]], n, -n).astype(np.int32))], names=["h", "key", "n"])

    def meet(batches):
        held, kinds, tokens = None, 0, 0
        schema = ["key", "rare", "known", "logs", "copies"]

        def work(h, key, n):
            nonlocal kinds, tokens
            new = np.concatenate([[True], h[1:] != h[:-1]])
            first = np.flatnonzero(new)
            count = np.add.reduceat(np.maximum(n, 0).astype(np.int64), first)
            kinds, tokens = kinds + int((count > 0).sum()), tokens + int(count.sum())
            c = count[np.cumsum(new) - 1]
            size = np.abs(n).astype(np.int64)
            return pa.RecordBatch.from_arrays([pa.array(key), pa.array(size), pa.array(size * (c > 0)), pa.array(size * np.log10(c + ADD)), pa.array((n == 0).astype(np.int64))], names=schema)

        for batch in batches:
            now = [batch.column(i).to_numpy() for i in range(3)]
            held = now if held is None else [np.concatenate(x) for x in zip(held, now, strict=True)]
            if len(held[0]):
                last = int(np.searchsorted(held[0], held[0][-1]))
                if last:
                    yield work(*(x[:last] for x in held))
                    held = [x[last:] for x in held]
        if held is not None and len(held[0]):
            yield work(*held)
        yield pa.RecordBatch.from_arrays([pa.array([None], pa.int64()), pa.array([0]), pa.array([kinds]), pa.array([float(tokens)]), pa.array([0])], names=schema)

    rows = docs.select("key", "text", "train").mapInArrow(spread, "h long, key long, n int")
    met = rows.repartition("h").sortWithinPartitions("h").mapInArrow(meet, "key long, rare long, known long, logs double, copies long")
    return met.groupBy("key").agg(*(F.sum(c).alias(c) for c in ("rare", "known", "logs", "copies")))


def scored(docs: DataFrame, sent) -> DataFrame:
    """(doc_id, held_out, key, n_tokens, known, logs, unknown, unknown_logs, model) from the common words. sent: broadcast of (ranked, weights, classes, counts)."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches):
        ranked, flat, classes, counts = sent.value
        words, p = Words(ranked), unpack(flat, classes)
        logs_of, known_of = np.log10(counts + ADD), counts > 0
        logs_of[1], known_of[1] = 0, False
        for batch in batches:
            for part in sliced(batch, TOGETHER):
                pieces = [words.texts(x.column(2)) for x in sliced(part)]
                ids = np.concatenate([x[0] for x in pieces])
                sizes = np.concatenate([np.diff(x[2]) for x in pieces])
                offsets = np.concatenate([[0], np.cumsum(sizes)])
                add = lambda values: np.add.reduceat(values, offsets[:-1])  # noqa: B023, E731
                outside = ids >= words.known
                model = np.where(outside, 1, ids)
                yield pa.RecordBatch.from_arrays(
                    [
                        part.column(0),
                        part.column(3),
                        part.column(1),
                        pa.array(sizes),
                        pa.array(add(known_of[ids].astype(np.int64))),
                        pa.array(add(logs_of[ids])),
                        pa.array(add((model == 1).astype(np.int64))),
                        pa.array(add(np.where(outside, logs_of[ids], 0.0))),
                        pa.array(score_texts(p, model, offsets)),
                    ],
                    names=["doc_id", "held_out", "key", "n_tokens", "known", "logs", "unknown", "unknown_logs", "model"],
                )

    return docs.select("doc_id", "key", "text", (~F.col("train")).alias("held_out")).mapInArrow(run, f"doc_id {kind}, held_out boolean, key long, n_tokens long, known long, logs double, unknown long, unknown_logs double, model double")


def score_language(docs: DataFrame) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of each document."""
    context = docs.sparkSession.sparkContext
    rows = docs.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("key"), (crc_remainder("doc_id", HELD_OUT) != 0).alias("train"))
    train = rows.where("train")
    ranked, frequency = ranked_words(train)
    counts = np.concatenate([[train.count(), 0], frequency]).astype(np.float64)
    known = min(len(ranked) + 2, VOCABULARY)
    classes = -(-known // CLASS)
    # what lies beyond the common words is not counted yet; a twentieth of all tokens is near enough to start from
    first = np.concatenate([[counts[0], frequency[known - 2 :].sum() + frequency.sum() // 20], frequency[: known - 2]]).astype(float)
    flat = start(first, classes)
    for _ in range(ROUNDS):
        flat = train_round(train, context.broadcast((ranked, flat, classes)))
    sent = context.broadcast((ranked, flat, classes, counts))
    rare = cut(rare_words(rows, sent))
    one = rare.where("key IS NULL").first()
    rare_kinds, rare_tokens = (one["known"], one["logs"]) if one else (0, 0.0)
    outside = counts[known:]
    tokens, kinds = int(counts.sum() + rare_tokens), int((counts > 0).sum() + rare_kinds)
    unknown_tokens, unknown_kinds = float(outside.sum() + rare_tokens), int((outside > 0).sum() + rare_kinds)
    per_token = math.log10(tokens + ADD * (kinds + 1))
    per_unknown = math.log10(unknown_tokens + ADD * (unknown_kinds + 1))
    sums = rare.where("key IS NOT NULL").select("key", (F.col("known") / F.col("copies")).cast("long").alias("rare_known"), (F.col("logs") / F.col("copies")).alias("rare_logs"))
    return scored(rows, sent).join(sums, "key").select(
        "doc_id",
        "held_out",
        "n_tokens",
        (F.col("known") + F.col("rare_known")).alias("n_known"),
        F.lit(tokens).cast("long").alias("train_tokens"),
        (F.col("logs") + F.col("rare_logs") - F.col("n_tokens") * F.lit(per_token)).alias("base_score"),
        (F.col("model") + F.col("unknown_logs") + F.col("rare_logs") - F.col("unknown") * F.lit(per_unknown)).alias("score"),
    )


def op6_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_language(table(spark, sf_dir, "documents"))
