"""Masked pseudo-likelihood scoring with a bidirectional window network (operator 6).

Words are the bytes between blanks, lower case. The ``LISTED`` most frequent words of all documents (counted by
64-bit hash) are tokens with numbers of their own. Every other word is a mark and its bytes: the vocabulary
is open, and no two texts that differ in their lower-cased words have the same tokens.

The network predicts every listed word or mark from its two neighbours of that kind on either side: the neighbours'
vectors (one table for each place) are added, squashed, and read by a softmax in two steps, first over clusters
of numbers, then within the cluster. The bytes behind a mark are scored by a count model of all unlisted words of
the corpus: every byte, and the word's end, given the byte before it. Its counts hold every word that is scored,
so no event has probability 0, and the probabilities of all unlisted words add up to that of the mark. A text's score
is the sum of the log-probabilities of its tokens; the mean over its tokens is given beside it. As neighbours, unlisted
words share the vector of the mark.

Training is data-parallel over shards of the corpus, which are made by hash of id and text and put in order of that
hash, about ``SHARD_WORDS`` words each; their number follows the corpus. In each round every shard starts from the
common weights, learns from its next share of documents, and the weights are averaged by the number of words, in order of the
shards; after all rounds, every document has been learnt once. So weights and scores do not depend on how the input is split or ordered. A caller may ask for one document in
``one_in`` (by hash of the id) instead; the registered query does not. Texts are read three times: for the words' counts,
for the shards' numbers (two bytes a word, written once) and the spellings, and for the scores.

Counts and weights are added up in two steps by key, each a running sum, so what a task holds does not grow with the
corpus; the driver gets one set of weights (some 1.3 MB).

Edge cases: null and blank texts have score 0, no tokens and a null mean; neighbours beyond a text's ends
are a fixed mark; repeated rows get equal scores; a null doc_id is scored and trained on like others
(never in a share of one in several); other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from weft.llm.common import _LOWER, U64, blocks, forget, over_batches, shared_dir, stored, width, words

VOCAB, CLUSTERS, DIM = 4096, 64, 16
#: Numbers below LISTED are words, MARK stands before a spelled word, and those from BYTES on are its bytes.
MARK = LISTED = VOCAB - 257
BYTES = VOCAB - 256
#: Bytes and, as the last, a word's start (row) or end (column).
SYMBOLS = 257
HELD_WORDS = 1 << 20
SLOT_BITS = 20
PLACES = (-2, -1, 1, 2)
#: Pieces that sums are cut into, and how many summands meet in the first step.
PARTS, FAN = 8, 64
#: Words of a shard, and of a row of its numbers at most.
SHARD_WORDS, ROW_WORDS = 1 << 22, 1 << 22
#: Words scored at a time: their tables stay in the cache.
SCORED = 8192
SIZE = len(PLACES) * (VOCAB + 1) * DIM + DIM * CLUSTERS + CLUSTERS + CLUSTERS * DIM * (VOCAB // CLUSTERS) + VOCAB


def _sums(kind: str, to: str):
    """Running sums of the binary arrays by part and group, in the order of the rows."""

    def run(batches):
        totals: dict[tuple[int, int], np.ndarray] = {}
        for batch in batches:
            cols = [batch.column(k).to_pylist() for k in range(3)]
            for part, group, raw in zip(*cols, strict=True):
                x = np.frombuffer(raw, kind).astype(to)
                if (part, group) in totals:
                    totals[part, group] += x
                else:
                    totals[part, group] = x
        for (part, group), x in totals.items():
            yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([group], pa.int64()), pa.array([x.tobytes()], pa.binary())], names=["part", "number", "raw"])

    return run


def _added(df: DataFrame, kind: str, to: str) -> np.ndarray:
    """Sum of the arrays of rows (part, number, raw), added in order of their numbers."""
    schema = "part int, number long, raw binary"
    for last in (False, True):
        group = F.lit(0).cast("long") if last else F.floor(F.col("number") / FAN).cast("long")
        rows = df.withColumn("sums", group)
        rows = rows.repartition(PARTS, "part") if last else rows.repartition(width(df.sparkSession), "part", "sums")
        df = rows.sortWithinPartitions("part", "number").select("part", "sums", "raw").mapInArrow(_sums(to if last else kind, to), schema)
    rows = sorted(df.collect(), key=lambda r: r.part)
    return np.concatenate([np.frombuffer(bytes(r.raw), to) for r in rows]) if rows else np.zeros(0, to)


class Vocabulary:
    """Hashes of the listed words by number, in a table without clashes."""

    def __init__(self, hashes: np.ndarray):
        self.hashes = np.append(hashes.astype(U64), U64(0))
        rng, bits, tries = np.random.default_rng(5), SLOT_BITS, 0
        while True:
            self.factor, self.shift = U64(int(rng.integers(1, 1 << 63)) * 2 + 1), U64(64 - bits)
            at = self._slots(self.hashes[:-1])
            if len(np.unique(at)) == len(at):
                break
            tries += 1
            bits += tries % 64 == 0
        self.slot = np.full(1 << bits, len(at), np.int16)
        self.slot[at] = np.arange(len(at))

    def _slots(self, h: np.ndarray) -> np.ndarray:
        return ((h * self.factor) >> self.shift).astype(np.int64)

    def numbers(self, h: np.ndarray) -> np.ndarray:
        """Numbers of listed words, MARK for others."""
        k = self.slot[self._slots(h)]
        return np.where((self.hashes[k] == h) & (k < len(self.hashes) - 1), k, MARK).astype(np.int32)


def _word_counts(batches):
    """(hash, count) of the words of a task's texts; some words more than once where a task has very many."""
    hashes, counts, held = [], [], 0

    def merged():
        h, n = np.concatenate(hashes), np.concatenate(counts)
        order = np.argsort(h, kind="stable")
        h, n = h[order], n[order]
        first = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
        return h[first], np.add.reduceat(n, first)

    def out(h, n):
        for i in range(0, len(h), 1 << 16):
            yield pa.RecordBatch.from_arrays([pa.array(h[i : i + (1 << 16)].view(np.int64)), pa.array(n[i : i + (1 << 16)])], names=["word", "n"])

    for b in batches:
        for _, _, data, offs in blocks(b.column(0)):
            h, n = np.unique(words(data, offs)[0], return_counts=True)
            hashes.append(h)
            counts.append(n.astype(np.int64))
            held += len(h)
            if held > 2 * HELD_WORDS:
                h, n = merged()
                if len(h) > HELD_WORDS:
                    yield from out(h, n)
                    h, n = h[:0], n[:0]
                hashes, counts, held = [h], [n], len(h)
    if held:
        yield from out(*merged())


def vocabulary(texts: DataFrame, where: str = "") -> tuple[Vocabulary, int]:
    """(the most frequent words over all documents, frequent ones first; the number of words)."""
    counts = texts.mapInArrow(_word_counts, "word long, n long").groupBy("word").agg(F.sum("n").alias("n"))
    counts = stored(counts, "words", where or shared_dir(texts.sparkSession))
    top = counts.orderBy(F.desc("n"), "word").limit(LISTED).collect()
    return Vocabulary(np.array([r.word for r in top], np.int64).view(U64)), counts.agg(F.sum("n").alias("n")).first().n or 0


def listed(data: np.ndarray, offs: np.ndarray, number: Vocabulary) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(numbers of the words, MARK for unlisted ones; counts of words by text; starts and ends of the unlisted ones)"""
    h, counts, starts, ends = words(data, offs)
    t = number.numbers(h)
    spelled = t == MARK
    return t, counts, starts[spelled], ends[spelled]


def token_counts(offs: np.ndarray, counts: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    text = np.searchsorted(offs, starts, side="right") - 1
    return counts + np.bincount(text, ends - starts, len(counts)).astype(np.int64)


def tokens(data: np.ndarray, offs: np.ndarray, number: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """(token numbers, counts by text)"""
    t, counts, starts, ends = listed(data, offs, number)
    size = np.ones(len(t), np.int64)
    size[t == MARK] += ends - starts
    first = np.cumsum(size) - size
    out = np.zeros(int(size.sum()), np.int32)
    out[first] = t
    many = ends - starts
    step = np.arange(int(many.sum())) - np.repeat(np.cumsum(many) - many, many)
    out[np.repeat(first[t == MARK] + 1, many) + step] = BYTES + _LOWER[data[np.repeat(starts, many) + step]].astype(np.int32)
    return out, token_counts(offs, counts, starts, ends)


def spelling_counts(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Counts of (symbol before, symbol) in words, flat."""
    low = _LOWER[data].astype(np.int64)
    inside = np.zeros(len(data) + 1, np.int8)
    inside[starts + 1] += 1
    inside[ends] -= 1
    at = np.flatnonzero(np.cumsum(inside[:-1], dtype=np.int8))
    keys = (low[at - 1] * SYMBOLS + low[at], (SYMBOLS - 1) * SYMBOLS + low[starts], low[ends - 1] * SYMBOLS + SYMBOLS - 1)
    return sum(np.bincount(k, minlength=SYMBOLS * SYMBOLS) for k in keys)


def _numbered(number: Vocabulary):
    """Batches of (shard, h, text) to rows of numbers, and to counts of spellings at the end of a task (shards below 0)."""

    def run(batches):
        from pyspark import TaskContext

        spellings = np.zeros(SYMBOLS * SYMBOLS, np.int64)
        for batch in batches:
            for i, j, data, offs in blocks(batch.column(2)):
                t, counts, starts, ends = listed(data, offs, number)
                spellings += spelling_counts(data, starts, ends) if len(starts) else 0
                at = np.concatenate([[0], np.cumsum(counts)])
                raw = t.astype("<u2").tobytes()
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), batch.column(1).slice(i, j - i), pa.array([raw[2 * a : 2 * b] for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)], pa.binary())], names=["shard", "h", "raw"])
        task = TaskContext.get()
        own = [p.tobytes() for p in np.array_split(spellings, PARTS)]
        yield pa.RecordBatch.from_arrays([pa.array(range(-PARTS, 0), pa.int32()), pa.array([task.partitionId() if task else 0] * PARTS, pa.int64()), pa.array(own, pa.binary())], names=["shard", "h", "raw"])

    return run


def _shards(batches):
    """Sorted rows (shard, h, raw) to rows (shard, number, words, lengths); spellings stay as they are."""
    held, size, last, number = [], 0, None, 0

    def row():
        return pa.RecordBatch.from_arrays([pa.array([last], pa.int32()), pa.array([number], pa.int64()), pa.array([b"".join(held)], pa.binary()), pa.array([np.array([len(x) // 2 for x in held], "<i4").tobytes()], pa.binary())], names=["shard", "number", "words", "lengths"])

    for batch in batches:
        for shard, h, raw in zip(*[batch.column(k).to_pylist() for k in range(3)], strict=True):
            if held and (shard != last or size >= 2 * ROW_WORDS):
                yield row()
                held, size, number = [], 0, number + 1 if shard == last else 0
            last = shard
            if shard < 0:
                number = h
                held = [raw]
                yield row()
                held, number = [], 0
            elif raw:
                held.append(raw)
                size += len(raw)
    if held:
        yield row()


def numbered_shards(rows: DataFrame, number: Vocabulary, words_: int, where: str) -> DataFrame:
    """shard, number, words, lengths: the corpus as numbers of words (two bytes each) in shards that do not depend on how the
    rows are split; shards below 0 are parts of the counts of spellings."""
    spark = rows.sparkSession
    shards = max(1, -(-words_ // SHARD_WORDS))
    h = F.xxhash64("doc_id", "text")
    placed = rows.where("text is not null").select(F.pmod(h, F.lit(shards)).cast("int").alias("shard"), h.alias("h"), "text")
    numbers = placed.mapInArrow(_numbered(number), "shard int, h long, raw binary")
    dealt = numbers.repartition(max(width(spark), shards), "shard").sortWithinPartitions("shard", "h")
    return stored(dealt.mapInArrow(_shards, "shard int, number long, words binary, lengths binary"), "shards", where)


def spelling(shards: DataFrame) -> np.ndarray:
    """Log-probabilities [symbol before, symbol] in the unlisted words of all documents; 0 where none has it."""
    size = SYMBOLS * SYMBOLS
    counts = _added(shards.where("shard < 0").select((-F.col("shard")).alias("part"), "number", F.col("words").alias("raw")), "<i8", "<i8")
    if len(counts):  # parts came from the last to the first
        cuts = [len(p) for p in np.array_split(np.arange(size), PARTS)]
        ends = np.cumsum(cuts[::-1])
        counts = np.concatenate([counts[e - c : e] for e, c in zip(ends, cuts[::-1], strict=True)][::-1])
    n = (counts if len(counts) else np.zeros(size)).reshape(SYMBOLS, SYMBOLS).astype(np.float64)
    with np.errstate(divide="ignore", invalid="ignore"):
        return np.where(n > 0, np.log(n / n.sum(axis=1, keepdims=True)), 0.0)


def spelled(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Log-probability of every word's bytes and end."""
    low = _LOWER[data].astype(np.int64)
    out = table[SYMBOLS - 1][low[starts]] + table[low[ends - 1], SYMBOLS - 1]
    some = np.flatnonzero(ends - starts > 1)
    if len(some):  # each word's sum by itself, so that rounding does not depend on its neighbours
        steps = table.ravel()[low[:-1] * SYMBOLS + low[1:]]
        bounds = np.stack([starts[some], ends[some] - 1], axis=1).ravel()
        out[some] += np.add.reduceat(np.append(steps, 0.0), bounds)[::2]
    return out


class Network:
    def __init__(self, flat: np.ndarray):
        self.flat, at = flat, 0
        shapes = {"near": (len(PLACES), VOCAB + 1, DIM), "top": (DIM, CLUSTERS), "top_bias": (CLUSTERS,), "leaf": (CLUSTERS, DIM, VOCAB // CLUSTERS), "leaf_bias": (CLUSTERS, VOCAB // CLUSTERS)}
        for name, shape in shapes.items():
            n = int(np.prod(shape))
            setattr(self, name, flat[at : at + n].reshape(shape))
            at += n

    @staticmethod
    def start(seed: int = 3) -> np.ndarray:
        flat = (np.random.default_rng(seed).standard_normal(SIZE) * 0.05).astype(np.float32)
        # bytes are not the network's to predict
        bias = Network(flat).leaf_bias
        number = np.arange(BYTES, VOCAB)
        bias[number % CLUSTERS, number // CLUSTERS] = -50
        return flat

    @staticmethod
    def contexts(t: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """[places, tokens]: neighbours' numbers, VOCAB beyond a text's ends."""
        text = np.repeat(np.arange(len(counts)), counts)
        out = np.full((len(PLACES), len(t)), VOCAB, np.int32)
        for k, p in enumerate(PLACES):
            if p < 0 and len(t) > -p:
                same = text[-p:] == text[:p]
                out[k, -p:][same] = t[:p][same]
            elif p > 0 and len(t) > p:
                same = text[:-p] == text[p:]
                out[k, :-p][same] = t[p:][same]
        return out

    def hidden(self, c: np.ndarray) -> np.ndarray:
        x = self.near[0][c[0]]
        for k in range(1, len(PLACES)):
            x = x + self.near[k][c[k]]
        return np.tanh(x)

    @staticmethod
    def _exps(x: np.ndarray) -> np.ndarray:
        """Numbers in proportion to the softmax of every column, in place (reductions over rows are the fast ones)."""
        x -= x.max(axis=0)
        return np.exp(x, out=x)

    def _read(self, h: np.ndarray, weights: np.ndarray, bias: np.ndarray) -> np.ndarray:
        return self._exps(weights.T @ h.T + bias[:, None])

    @staticmethod
    def _by_cluster(t: np.ndarray):
        key = (t % CLUSTERS).astype(np.uint8)
        order = np.argsort(key, kind="stable")
        ends = np.searchsorted(key[order], np.arange(CLUSTERS + 1))
        return ((k, order[ends[k] : ends[k + 1]]) for k in range(CLUSTERS) if ends[k] < ends[k + 1])

    def log_probs(self, t: np.ndarray, c: np.ndarray) -> np.ndarray:
        out = np.zeros(len(t), np.float32)
        for i in range(0, len(t), SCORED):
            out[i : i + SCORED] = self._log_probs(t[i : i + SCORED], c[:, i : i + SCORED])
        return out

    def _log_probs(self, t: np.ndarray, c: np.ndarray) -> np.ndarray:
        h = self.hidden(c)
        e = self._read(h, self.top, self.top_bias)
        out = np.log(e[t % CLUSTERS, np.arange(len(t))] / e.sum(axis=0) + 1e-12)
        for k, at in self._by_cluster(t):
            e = self._read(h[at], self.leaf[k], self.leaf_bias[k])
            out[at] += np.log(e[t[at] // CLUSTERS, np.arange(len(at))] / e.sum(axis=0) + 1e-12)
        return out

    def learn(self, t: np.ndarray, c: np.ndarray, rate: float) -> None:
        """One step of gradient ascent on the mean log-probability of a small batch."""
        n = len(t)
        h = self.hidden(c)
        g = self._read(h, self.top, self.top_bias)
        g /= -g.sum(axis=0)
        g[t % CLUSTERS, np.arange(n)] += 1
        gh = g.T @ self.top.T
        self.top += rate * (g @ h).T / n
        self.top_bias += rate * g.mean(axis=1)
        for k, at in self._by_cluster(t):
            near = h[at]
            q = self._read(near, self.leaf[k], self.leaf_bias[k])
            q /= -q.sum(axis=0)
            q[t[at] // CLUSTERS, np.arange(len(at))] += 1
            gh[at] += q.T @ self.leaf[k].T
            self.leaf[k] += rate * (q @ near).T / n
            self.leaf_bias[k] += rate * q.sum(axis=1) / n
        gh *= 1 - h * h
        for k in range(len(PLACES)):
            # rows that share a neighbour add up; frequent words take the mean of a few, so that steps stay bounded
            order = np.argsort(c[k].astype(np.int16), kind="stable")
            key = c[k][order]
            first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
            total = np.add.reduceat(gh[order], first, axis=0)
            many = np.diff(np.concatenate([first, [n]]))
            self.near[k][key[first]] += rate * total / np.maximum(many, 32).astype(np.float32)[:, None]


def train(shards: DataFrame, rounds: int = 2, rate: float = 2.0, batch_tokens: int = 4096) -> np.ndarray:
    """Weights after some rounds of local learning and averaging. Round k of n takes the k-th n-th of each row's documents."""
    flat = Network.start()
    rows = shards.where("shard >= 0").select("shard", "words", "lengths", "number")
    for k in range(rounds):

        def run(batches, begin=flat, k=k):
            state, n, last = begin.copy(), 0, None

            def out():
                raw = [np.append(p.astype("<f8") * n, float(n)).tobytes() for p in np.array_split(state, PARTS)]
                return pa.RecordBatch.from_arrays([pa.array(range(PARTS), pa.int32()), pa.array([last] * PARTS, pa.int64()), pa.array(raw, pa.binary())], names=["part", "number", "raw"])

            for batch in batches:
                for shard, words_, lengths in zip(*[batch.column(c).to_pylist() for c in range(3)], strict=True):
                    if last is not None and shard != last:
                        yield out()
                        state, n = begin.copy(), 0
                    last = shard
                    net = Network(state)
                    t, counts = np.frombuffer(words_, "<u2").astype(np.int32), np.frombuffer(lengths, "<i4").astype(np.int64)
                    ends = np.cumsum(counts)
                    i, last_text = (len(counts) * k // rounds, len(counts) * (k + 1) // rounds)
                    n += int(counts[i:last_text].sum())
                    while i < last_text:  # texts of some 16 batches at a time
                        j = min(max(i + 1, int(np.searchsorted(ends, (ends[i - 1] if i else 0) + 16 * batch_tokens, side="right"))), last_text)
                        own = t[ends[i] - counts[i] : ends[j - 1]]
                        c = Network.contexts(own, counts[i:j])
                        for a in range(0, len(own), batch_tokens):
                            net.learn(own[a : a + batch_tokens], c[:, a : a + batch_tokens], rate / (1 + k))
                        i = j
            if last is not None:
                yield out()

        ordered = rows.repartition(max(1, width(shards.sparkSession)), "shard").sortWithinPartitions("shard", "number")
        total = _added(ordered.mapInArrow(run, "part int, number long, raw binary"), "<f8", "<f8")
        if not len(total):
            break
        ends = np.cumsum([len(p) + 1 for p in np.array_split(np.arange(SIZE), PARTS)])
        if not total[-1]:
            continue
        flat = np.concatenate([p[:-1] / p[-1] for p in np.split(total, ends[:-1])]).astype(np.float32)
    return flat


def pseudo_likelihood(docs: DataFrame, one_in: int = 1, rounds: int = 2) -> DataFrame:
    """doc_id, n_tokens, log_likelihood, mean_log_likelihood; one row per row of docs."""
    spark = docs.sparkSession
    where = shared_dir(spark)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    number, size = vocabulary(rows.select("text").where("text is not null"), where)
    shards = numbered_shards(rows, number, size, where)
    table = spelling(shards)
    share = shards if one_in == 1 else numbered_shards(rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(one_in)) == 0), number, -(-size // one_in), f"{where}/share")
    flat = train(share, rounds)
    forget(spark, where, "words", "shards", "share")

    def run(batch):
        net = Network(flat)
        for i, j, data, offs in blocks(batch.column(1)):
            t, counts, starts, ends = listed(data, offs, number)
            total = np.zeros(j - i)
            if len(t):
                x = net.log_probs(t, Network.contexts(t, counts)).astype(np.float64)
                x[t == MARK] += spelled(data, starts, ends, table)
                total = np.bincount(np.repeat(np.arange(j - i), counts), x, j - i)
            counts = token_counts(offs, counts, starts, ends)
            yield {"doc_id": batch.column(0).slice(i, j - i), "n_tokens": counts, "log_likelihood": total, "mean_log_likelihood": [x / n if n else None for x, n in zip(total.tolist(), counts.tolist(), strict=True)]}

    return over_batches(rows, run, "doc_id long, n_tokens long, log_likelihood double, mean_log_likelihood double")
