"""Masked pseudo-likelihood with a bidirectional window network in numpy.

A token is hidden and predicted from two tokens on either side. The network turns the
window into the weights of some classes; a word's probability is the sum over the
classes of the weight times the word's share of the class. Network and classes are
learned together in one pass over all different texts; then every word of the corpus
is counted in every class, each time by the weights of its window. Those counts,
which grow with the corpus, are what documents are scored with.

The pass goes over shards of some million tokens, dealt by the hashes of the texts.
The first shard is one stretch; two go on from its network side by side and their
networks are averaged, then four, and so on until no shard is left. What a shard
makes of a network depends on nothing else, and averages are taken in the shards'
order, so that the network does not depend on how the rows are dealt.
"""

from __future__ import annotations

import uuid
import zlib
from array import array
from collections import Counter
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grovewalk.llm.common import cut, ensure_checkpoint_dir, rows_of

#: Places of the window, before and after the hidden token.
PLACES = (-2, -1, 1, 2)
GAP = max(map(abs, PLACES))
#: Size of an embedding, and classes of words.
SIZE, CLASSES = 8, 8
#: Words with an embedding of their own: the most frequent of all different texts. Others share that of their last letters.
OWN_WORDS, ENDINGS, LETTERS = 16_384, 4096, 3
#: Of what sample() returns; no model depends on it.
SAMPLE_TEXTS, SAMPLE_CHARS = 4000, 20_000
#: About so many tokens are one stretch of training; so many are a piece of a text, which trains in one shard.
SHARD_TOKENS, PIECE = 1 << 21, 1 << 14
#: About so many tokens are numbered together: each block names its words anew, so large ones are hashed and counted less often. So many inputs' embeddings are averaged in one group.
BLOCK_TOKENS, SLICE = 2_000_000, 256
#: Hashes of texts have so many bits.
HASH_BITS = 53
BATCH, RATE, FORGET = 2048, 0.3, 0.998
#: Weights of classes are counted as whole numbers of this fraction, so that sums do not depend on their order.
UNIT = 256
#: Different words that a worker numbers before it starts anew. It changes no result.
KEPT_WORDS = 300_000
#: A word that occurs less often is not told from unseen ones, which share what such words leave of an ending over all spellings.
LEAST_COUNT = 2
SPELLING_BITS = 32
#: So many words are all held in memory. Of more, the least frequent are looked up by a join: a share of all tokens,
#: so that its rows follow the input, or what is over HEAD words. Their classes are joined with them, so that it changes no result.
ALL_HELD, JOINED_SHARE, HEAD = 100_000, 0.05, 500_000


def ending(word: str) -> int:
    return zlib.crc32(word[-LETTERS:].encode()) % ENDINGS


def word_id(word: str) -> int:
    """The ending and, times ENDINGS, a spelling. Modulo ENDINGS it is the ending."""
    return ending(word) + ENDINGS * (xxhash.xxh3_64_intdigest(word.encode()) >> 64 - SPELLING_BITS)


def tokens(text: str | None) -> list[str]:
    return (text or "").lower().split()


def laid_out(docs: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """The numbers (from 1) of documents, zeros between them, and the places of the tokens."""
    gap = np.zeros(GAP, docs[0].dtype if docs else np.int64)
    flat = np.concatenate([gap, *(x for d in docs for x in (d, gap))])
    return flat, np.flatnonzero(flat)


@dataclass
class WindowNetwork:
    """Embeddings of the two sides, output weights and biases; own has the input number of each word with an embedding of its own.

    Input 0 lies outside a document, 1 to ENDINGS are endings.
    """

    left: np.ndarray
    right: np.ndarray
    out: np.ndarray
    bias: np.ndarray
    own: dict[str, int]

    @classmethod
    def start(cls, own: list[str]) -> WindowNetwork:
        rng = np.random.default_rng(17)
        small = lambda *shape: (rng.standard_normal(shape) * 0.3).astype(np.float32)
        n = 1 + ENDINGS + len(own)
        return cls(small(n, SIZE), small(n, SIZE), 2 * small(SIZE, CLASSES), np.zeros(CLASSES, np.float32), {w: 1 + ENDINGS + k for k, w in enumerate(own)})

    def input(self, word: str) -> int:
        return self.own.get(word) or 1 + ending(word)

    def hidden(self, flat: np.ndarray, at: np.ndarray) -> np.ndarray:
        return sum((self.left if p < 0 else self.right)[flat[at + p]] for p in PLACES) * np.float32(1 / len(PLACES))

    def folded(self) -> Gate:
        """The same network with the output weights inside the embeddings."""
        share = np.float32(1 / len(PLACES))
        return Gate(self.left @ self.out * share, self.right @ self.out * share, self.bias, self.own)


class Training:
    """A network that is being fitted.

    The classes' words follow the weights that the words themselves confirm, the
    weights follow those. A step divides by the root of the squares of past
    gradients; earlier counts of the classes fade, as the network that made them
    was worse.
    """

    def __init__(self, net: WindowNetwork):
        start = lambda w: np.full(w.shape, 1e-4, np.float32)
        self.both, self.out, self.bias = np.concatenate([net.left, net.right], axis=1), net.out.copy(), net.bias.copy()
        self.squares, self.out_squares, self.bias_squares = start(self.both), start(self.out), start(self.bias)
        self.words = self.total = None

    def network(self, own: dict[str, int]) -> WindowNetwork:
        return WindowNetwork(np.ascontiguousarray(self.both[:, :SIZE]), np.ascontiguousarray(self.both[:, SIZE:]), self.out, self.bias, own)

    def over(self, flat: np.ndarray, at: np.ndarray) -> None:
        """One pass over the tokens at these places, in order."""
        n_inputs, both, out, bias = len(self.both), self.both, self.out, self.bias
        if self.words is None:
            seen = np.bincount(flat[at], minlength=n_inputs)[:, None] + 0.5
            self.words = (seen * (1 + 0.2 * np.random.default_rng(18).random((n_inputs, CLASSES))) * (0.02 / CLASSES)).astype(np.float32)
            self.total = self.words.sum(axis=0)
        words, total = self.words, self.total
        kind = np.uint16 if n_inputs <= 1 << 16 else np.int64  # short numbers are sorted faster
        for k in range(0, len(at), BATCH):
            mine = at[k : k + BATCH]
            root = np.sqrt(len(mine))
            around = flat[mine[0] - GAP : mine[-1] + GAP + 1].astype(np.int64)
            n, mine = len(around), mine - (mine[0] - GAP)
            w, rows = around[mine], both.take(around, axis=0)
            side = {p: slice(0, SIZE) if p < 0 else slice(SIZE, 2 * SIZE) for p in PLACES}
            h = sum(rows[GAP + q : n - GAP + q, side[q]] for q in PLACES)[mine - GAP] * np.float32(1 / len(PLACES))
            p = softmax(h @ out + bias)
            r = p * (words.take(w, axis=0) + 1e-3) / (total + 1e-3 * n_inputs)
            r /= halved(np.add, r)
            g = p - r
            dh = np.zeros((n, SIZE), np.float32)
            dh[mine] = (g @ out.T) / len(PLACES)
            back = np.zeros((n, 2 * SIZE + CLASSES), np.float32)
            for q in PLACES:
                back[GAP + q : n - GAP + q, side[q]] += dh[GAP : n - GAP]
            back[mine, 2 * SIZE :] = r
            ids, sums = sums_by(around.astype(kind), back)
            ids, step = ids.astype(np.int64), sums[:, : 2 * SIZE]
            squares = self.squares[ids] + step * step / len(mine)
            self.squares[ids] = squares
            both[ids] -= RATE * step / root / np.sqrt(squares + 1e-8)
            for table, step, m in ((out, h.T @ g / root, self.out_squares), (bias, g.sum(axis=0) / root, self.bias_squares)):
                m += step * step
                table -= RATE * step / np.sqrt(m + 1e-8)
            words *= FORGET
            total *= FORGET
            words[ids] += sums[:, 2 * SIZE :]
            total += sums[:, 2 * SIZE :].sum(axis=0)

    def parts(self) -> tuple[np.ndarray, np.ndarray]:
        """A row an input, and all that belongs to none."""
        return np.concatenate([self.both, self.squares, self.words], axis=1), np.concatenate([x.ravel() for x in (self.out, self.bias, self.out_squares, self.bias_squares, self.total)])

    def take(self, rows: np.ndarray, rest: np.ndarray) -> None:
        """Go on from such parts."""
        self.both, self.squares, self.words = (np.ascontiguousarray(x) for x in np.split(rows, [2 * SIZE, 4 * SIZE], axis=1))
        sizes = np.cumsum([SIZE * CLASSES, CLASSES, SIZE * CLASSES, CLASSES])
        out, self.bias, squares, self.bias_squares, self.total = (x.copy() for x in np.split(rest, sizes))
        self.out, self.out_squares = out.reshape(SIZE, CLASSES), squares.reshape(SIZE, CLASSES)


def softmax(z: np.ndarray) -> np.ndarray:
    """Over the classes of each row, by whole columns, as numpy is slow in reducing short rows."""
    z = z - halved(np.maximum, z)
    np.exp(z, out=z)
    z /= halved(np.add, z)
    return z


def halved(join: np.ufunc, z: np.ndarray) -> np.ndarray:
    """One column: the columns, a power of two of them, joined by neighbours until one is left."""
    while z.shape[1] > 1:
        z = join(z[:, 0::2], z[:, 1::2])
    return z


def sums_by(ids: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The different ids and the sums of their rows."""
    order = np.argsort(ids, kind="stable")
    start = np.flatnonzero(np.r_[True, np.diff(ids[order]) > 0])
    return ids[order][start], np.add.reduceat(rows.take(order, axis=0), start, axis=0)


@dataclass
class Gate:
    """The trained network: the classes' weights of a window. A weight depends on its own window only, to the last bit."""

    left: np.ndarray
    right: np.ndarray
    bias: np.ndarray
    own: dict[str, int]

    def weights(self, flat: np.ndarray, at: np.ndarray) -> np.ndarray:
        z = sum(((self.left if p < 0 else self.right).take(flat[at + p], axis=0) for p in PLACES), self.bias)
        return softmax(z)


class Numbering:
    """Numbers of the words that a worker has met, with their inputs and ids."""

    def __init__(self, gate: Gate):
        self.gate, self.of = gate, {}
        self.inputs, self.ids = array("i", [0]), array("q", [0])
        self.looked_up = None

    def __call__(self, text: str | None) -> np.ndarray:
        found = tokens(text)
        for w in set(found).difference(self.of):
            self.of[w] = len(self.ids)
            k = word_id(w)
            self.inputs.append(self.gate.own.get(w) or 1 + k % ENDINGS)
            self.ids.append(k)
        return np.fromiter(map(self.of.__getitem__, found), np.int64, len(found))

    def rows(self, model: Model) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The model's rows of all words met so far; only those that are new since the last call are looked up."""
        before = self.looked_up
        new = model.rows(np.array(self.ids[len(before[0]) if before else 0 :], np.int64))
        self.looked_up = tuple(map(np.concatenate, zip(before, new))) if before else new
        return self.looked_up


def _documents(batches, gate: Gate, many: int = 200_000, key: str = "doc_id"):
    """(numbering, keys, number arrays) of some documents at a time; a numbering that is full gives way to a new one."""
    number, ids, docs, n = Numbering(gate), [], [], 0
    for _, (keys, texts) in rows_of(batches, (key, "text")):
        for k, t in zip(keys, texts):
            ids.append(k)
            docs.append(number(t))
            n += len(docs[-1])
            if n >= many or len(number.of) > KEPT_WORDS:
                yield number, ids, docs
                ids, docs, n = [], [], 0
                number = Numbering(gate) if len(number.of) > KEPT_WORDS else number
    if ids:
        yield number, ids, docs


@dataclass
class Model:
    """The gate; shares of the classes: a row for each held word, then one for each ending of what is not kept; what an ending's other words share."""

    gate: Gate
    ids: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    shares: np.ndarray = field(default_factory=lambda: np.full((ENDINGS, CLASSES), 1 / ENDINGS, np.float32))
    other: np.ndarray = field(default_factory=lambda: np.full(ENDINGS, -SPELLING_BITS * np.log(2)))
    #: What all words have of each class.
    totals: np.ndarray = field(default_factory=lambda: np.full(CLASSES, float(ENDINGS)))
    #: id and counts of the kept words that are not held; None without any.
    rare: DataFrame | None = None

    def rows(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For word ids: the row of shares, what is added to the log, and whether the word is held."""
        at = np.searchsorted(self.ids, ids)
        at[at == len(self.ids)] = 0
        held = self.ids[at] == ids if len(self.ids) else np.zeros(len(ids), bool)
        return np.where(held, at, len(self.ids) + ids % ENDINGS), np.where(held, 0.0, self.other[ids % ENDINGS]), held

    def log_probability(self, number: Numbering, flat: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Of the token at each place, given its window, and whether its word is held. Kept words that are not held count as others, see gain()."""
        row, more, held = number.rows(self)
        inputs = np.array(number.inputs)[flat]
        out = np.empty(len(at))
        for k in range(0, len(at), 1 << 15):
            mine = at[k : k + (1 << 15)]
            out[k : k + (1 << 15)] = mixed(self.gate.weights(inputs, mine), self.shares.take(row[flat[mine]], axis=0)) + more[flat[mine]]
        return out, held[flat[at]]

    def gain(self, windows: np.ndarray, ids: np.ndarray, classes: np.ndarray) -> np.ndarray:
        """What kept words that are not held have over others of their ending, each in its window (see packed), by their counts."""
        around = np.zeros((len(ids), 2 * GAP + 1), np.int64)
        around[:, [GAP + p for p in PLACES]] = windows.astype(np.int64).view(np.uint16).reshape(-1, len(PLACES))
        weights = self.gate.weights(around.ravel(), np.arange(len(ids)) * (2 * GAP + 1) + GAP)
        own, ends = (classes / self.totals).astype(np.float32), ids % ENDINGS
        return mixed(weights, own) - mixed(weights, self.shares.take(len(self.ids) + ends, axis=0)) - self.other[ends]


def mixed(weights: np.ndarray, shares: np.ndarray) -> np.ndarray:
    """The log of the sum over classes of weight times share, row by row."""
    return np.log(np.maximum(halved(np.add, (weights * shares).astype(np.float64))[:, 0], 1e-300))


def packed(inputs: np.ndarray, at: np.ndarray) -> np.ndarray:
    """The inputs around each place as one number, 16 bits each: what its classes' weights follow from."""
    return np.stack([inputs[at + p] for p in PLACES], axis=1).astype(np.uint16).view(np.int64)[:, 0]


def sample(docs: DataFrame, texts: int = SAMPLE_TEXTS, chars: int = SAMPLE_CHARS) -> list[str]:
    """At most 1.5 times so many different texts, by hash; the same ones however the rows are dealt. It is for trials: train() takes all texts."""
    fits = docs.select("text").where((F.length("text") <= chars) & (F.length("text") > 0))
    n = fits.count()
    draw = F.shiftrightunsigned(F.xxhash64(F.lit(23), "text"), 11)
    share = int(min(1.0, texts / max(1, n)) * (1 << 53))
    some = fits.select("text", draw.alias("h")).where(F.col("h") <= share).dropDuplicates(["h"]).orderBy("h").limit(texts * 3 // 2)
    return [r["text"] for r in sorted(some.collect(), key=lambda r: r["h"])]


def fit_network(texts: list[str]) -> WindowNetwork:
    """The network fitted on some texts; the untrained one without any."""
    counts = Counter(w for t in texts for w in tokens(t))
    own = sorted((w for w, n in counts.items() if n > 1), key=lambda w: (-counts[w], w))[:OWN_WORDS]
    net = WindowNetwork.start(own)
    flat, at = laid_out([np.fromiter(map(net.input, d), np.int32, len(d)) for d in map(tokens, texts)])
    training = Training(net)
    if len(at):
        training.over(flat, at)
    return training.network(net.own)


def _blocks(docs: DataFrame) -> DataFrame:
    """The different texts as numbers of words, some texts a row: their hashes, how often each occurs, their lengths, all their tokens; and the words."""
    h = F.shiftrightunsigned(F.xxhash64(F.lit(23), "text"), 64 - HASH_BITS)
    texts = docs.where(F.length("text") > 0).select(h.alias("h"), F.xxhash64(F.lit(29), "text").alias("h2"), "text")
    texts = texts.groupBy("h", "h2").agg(F.first("text").alias("text"), F.count(F.lit(1)).alias("many"))

    def run(batches):
        of, found, n = {}, [], 0

        def row() -> pa.RecordBatch:
            hashes, many, docs = zip(*found)
            arrays = np.array(hashes, np.int64), np.array(many, np.int64), np.array([len(d) for d in docs], np.int64), np.concatenate(docs)
            return pa.RecordBatch.from_arrays([pa.array([n]), *(pa.array([a.tobytes()], pa.binary()) for a in arrays), pa.array([" ".join(of)])], names=["tokens", "hashes", "many", "lengths", "flat", "words"])

        for _, (hashes, many, texts) in rows_of(batches, ("h", "many", "text")):
            for h, m, t in zip(hashes, many, texts):
                words = tokens(t)
                for w in words:
                    if w not in of:
                        of[w] = len(of)
                if words:
                    found.append((h, m, np.fromiter(map(of.__getitem__, words), np.int32, len(words))))
                    n += len(words)
                if n >= BLOCK_TOKENS:
                    yield row()
                    of, found, n = {}, [], 0
        if found:
            yield row()

    return texts.select("h", "many", "text").mapInArrow(run, "tokens long, hashes binary, many binary, lengths binary, flat binary, words string")


def _of_blocks(batches):
    """(hashes, how often, texts as numbers from 1, words) of each row of _blocks."""
    for batch in batches:
        for k in range(batch.num_rows):
            row = {c: batch.column(batch.schema.get_field_index(c))[k] for c in batch.schema.names}
            hashes, many, lengths = (np.frombuffer(row[c].as_buffer(), np.int64) for c in ("hashes", "many", "lengths"))
            flat = np.frombuffer(row["flat"].as_buffer(), np.int32) + 1
            yield hashes, many, np.split(flat, np.cumsum(lengths)[:-1]), row["words"].as_py().split(" ")


def _own_words(blocks: DataFrame) -> list[str]:
    """The words that get an embedding of their own: the most frequent ones over all different texts, of those that occur twice."""

    def run(batches):
        counts = Counter()

        def rows() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(list(counts), pa.string()), pa.array(list(counts.values()), pa.int64())], names=["word", "n"])

        for _, _, docs, words in _of_blocks(batches):
            for w, n in zip(words, np.bincount(np.concatenate(docs), minlength=len(words) + 1)[1:].tolist()):
                counts[w] = counts.get(w, 0) + n
            if len(counts) > KEPT_WORDS:
                yield rows()
                counts = Counter()
        if counts:
            yield rows()

    counts = cut(blocks.mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n")).where("n > 1"))
    # no task may send all its candidates: first from which count on there are enough words
    most, floor, held = 1 << 16, 2, 0
    for r in sorted(counts.groupBy(F.least("n", F.lit(most)).alias("w")).agg(F.count(F.lit(1)).alias("k")).collect(), key=lambda r: -r["w"]):
        floor, held = r["w"], held + r["k"]
        if held >= OWN_WORDS:
            break
    top = cut(counts.where(F.col("n") >= floor).orderBy(F.desc("n"), "word").limit(OWN_WORDS))
    return [r["word"] for r in sorted(top.collect(), key=lambda r: (-r["n"], r["word"]))]


def _pieces(blocks: DataFrame, shared, shards: int) -> DataFrame:
    """Pieces of texts as inputs, with what stands around them: their round, shard, and place within it."""

    def run(batches):
        own = shared.value
        for hashes, _, docs, words in _of_blocks(batches):
            inputs = np.array([0, *(own.get(w) or 1 + ending(w) for w in words)])
            found = []
            for h, doc in zip(hashes.tolist(), docs):
                flat, _ = laid_out([inputs[doc].astype(np.uint16 if len(own) + ENDINGS < 1 << 16 else np.int32)])
                for k in range(0, len(doc), PIECE):
                    at = (h + k * 0x9E3779B97F4A7C15) % (1 << HASH_BITS)
                    shard = (at >> HASH_BITS - 32) * shards >> 32
                    found.append(((shard + 1).bit_length() - 1, shard, at, flat[k : k + PIECE + 2 * GAP].tobytes()))
            yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(zip(*found), (pa.int32(), pa.int32(), pa.int64(), pa.binary()))], names=["round", "shard", "at", "body"])

    return blocks.mapInArrow(run, "round int, shard int, at long, body binary")


def _fitted(shared):
    """Of the pieces of each shard: the network, in slices of inputs with how often each stood in a window, and what belongs to no input (slice -1)."""

    def run(batches):
        net, parts, kind = shared.value
        found: dict[int, list] = {}
        for _, (shards, at, bodies) in rows_of(batches, ("shard", "at", "body")):
            for shard, *piece in zip(shards, at, bodies):
                found.setdefault(shard, []).append(piece)
        for shard, pieces in found.items():
            pieces = [np.frombuffer(body, kind) for _, body in sorted(pieces)]
            ends = np.cumsum([len(x) for x in pieces])
            flat = np.concatenate(pieces)
            inner = np.ones(len(flat), bool)
            for k in range(1, GAP + 1):
                inner[ends - k] = False
                inner[np.r_[0, ends[:-1]] + k - 1] = False
            training, places = Training(net), np.flatnonzero(inner)
            if parts:
                training.take(*(x.copy() for x in parts))
            training.over(flat, places)
            rows, rest = training.parts()
            seen = np.bincount(flat, minlength=len(rows))
            slices = [(-1, b"", rest.tobytes()), *((k, seen[k : k + SLICE].tobytes(), rows[k : k + SLICE].tobytes()) for k in range(0, len(rows), SLICE))]
            names = ["slice", "shard", "tokens", "seen", "body"]
            columns = zip(*((k, shard, len(places), s, b) for k, s, b in slices))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int32(), pa.int32(), pa.int64(), pa.binary(), pa.binary()))], names=names)

    return run


def _mean(pdf):
    """The mean of a slice over shards: embeddings by how often their input stood in a window (of those that never did, all are alike), the rest by tokens."""
    pdf = pdf.sort_values("shard")
    tokens = pdf["tokens"].to_numpy(float)
    xs = np.stack([np.frombuffer(b, np.float32) for b in pdf["body"]]).astype(float)
    if pdf["slice"].iloc[0] < 0:
        mean = (xs * tokens[:, None]).sum(axis=0) / tokens.sum()
    else:
        seen = np.stack([np.frombuffer(b, np.int64) for b in pdf["seen"]]).astype(float)
        seen[:, seen.sum(axis=0) == 0] = 1
        xs = xs.reshape(*seen.shape, -1)
        inner = (xs[:, :, : 4 * SIZE] * seen[:, :, None]).sum(axis=0) / seen.sum(axis=0)[:, None]
        mean = np.concatenate([inner, (xs[:, :, 4 * SIZE :] * tokens[:, None, None]).sum(axis=0) / tokens.sum()], axis=1)
    return pdf.iloc[:1][["slice"]].assign(body=[mean.astype(np.float32).tobytes()])


def _network(blocks: DataFrame, folder: str) -> WindowNetwork:
    """The network fitted in one pass over all different texts."""
    spark = blocks.sparkSession
    net = WindowNetwork.start(_own_words(blocks))
    total = blocks.agg(F.sum("tokens")).first()[0]
    if not total:
        return net
    shards = -(-total // SHARD_TOKENS)
    own = spark.sparkContext.broadcast(net.own)
    _pieces(blocks, own, shards).write.partitionBy("round").option("compression", "zstd").option("parquet.block.size", 16 << 20).parquet(f"{folder}/pieces")
    training, parts, n = Training(net), None, len(net.left)
    plain = WindowNetwork(net.left, net.right, net.out, net.bias, {})
    pieces = spark.read.schema("shard int, at long, body binary, round int").parquet(f"{folder}/pieces")
    for k in range(shards.bit_length()):
        shared = spark.sparkContext.broadcast((plain, parts, np.uint16 if len(net.own) + ENDINGS < 1 << 16 else np.int32))
        many = min(1 << k, shards + 1 - (1 << k))
        mine = pieces.where(F.col("round") == k).select("shard", "at", "body").repartitionById(many, F.col("shard") - F.lit((1 << k) - 1))
        done = mine.mapInArrow(_fitted(shared), "slice int, shard int, tokens long, seen binary, body binary").groupBy("slice").applyInPandas(_mean, "slice int, body binary").collect()
        if not done:
            continue
        rest, *rows = (np.frombuffer(r["body"], np.float32) for r in sorted(done, key=lambda r: r["slice"]))
        parts = np.concatenate(rows).reshape(n, -1), rest
        shared.destroy()
    if parts:
        training.take(*parts)
    return training.network(net.own)


def _counter(shared):
    names = ["id", "n", *(f"c{k}" for k in range(CLASSES))]

    def run(batches):
        gate = shared.value
        for _, many, docs, words in _of_blocks(batches):
            ids = [word_id(w) for w in words]
            inputs = np.array([0, *(gate.own.get(w) or 1 + k % ENDINGS for w, k in zip(words, ids))])
            many = np.repeat(many, [len(d) for d in docs])
            flat, at = laid_out(docs)
            within, met, parts = inputs[flat], flat[at], np.empty((CLASSES, len(at)), np.uint16)
            for k in range(0, len(at), 1 << 15):
                parts[:, k : k + (1 << 15)] = np.rint(gate.weights(within, at[k : k + (1 << 15)]) * UNIT).T
            sums = (np.bincount(met, n, len(inputs))[1:].astype(np.int64) for n in (many, *(p * many for p in parts)))
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in (ids, *sums)], names=names)

    return run


def _words(counts: DataFrame, gate: Gate) -> Model:
    """The most frequent of the counted words with their shares, and the counts of the other kept ones."""
    classes = [f"c{k}" for k in range(CLASSES)]
    most = 1 << 16
    sizes = {r["w"]: r["k"] for r in counts.groupBy(F.least("n", F.lit(most)).alias("w")).agg(F.count(F.lit(1)).alias("k")).collect()}
    everything = sum(w * c for w, c in sizes.items())
    floor, words, joined = LEAST_COUNT, sum(c for w, c in sizes.items() if w >= LEAST_COUNT), sum(w * c for w, c in sizes.items() if w < LEAST_COUNT)
    all_held = words <= ALL_HELD
    for w in [] if all_held else sorted(w for w in sizes if LEAST_COUNT <= w < most):
        joined += w * sizes[w]
        if joined > JOINED_SHARE * everything and words <= HEAD:
            break
        floor, words = w + 1, words - sizes[w]
    # by ending, as the driver's sums must be exact: what is kept goes into the totals only
    rest, totals = np.ones((ENDINGS, CLASSES)), np.full(CLASSES, float(ENDINGS))
    for row in counts.groupBy((F.col("id") % ENDINGS).alias("b"), (F.col("n") >= LEAST_COUNT).alias("kept")).agg(*[F.sum(c).alias(c) for c in classes]).collect():
        mine = np.array([row[c] for c in classes], float)
        totals += mine
        if not row["kept"]:
            rest[row["b"]] += mine
    # single precision from here on: the driver and every worker hold a table of these
    table = counts.where(F.col("n") >= floor).select("id", *[F.col(c).cast("float") for c in classes]).toArrow()
    ids = table.column("id").to_numpy()
    order = np.argsort(ids)
    ids = ids[order]
    shares = np.empty((len(ids) + ENDINGS, CLASSES), np.float32)
    for k, c in enumerate(classes):
        held = table.column(c).to_numpy()[order]
        shares[:, k] = np.concatenate([held, rest[:, k]]) / totals[k]
    model = Model(gate, ids, shares, totals=totals)
    if floor > LEAST_COUNT:
        model.rare = counts.where((F.col("n") < floor) & (F.col("n") >= LEAST_COUNT)).select(F.col("id").alias("rare_id"), *classes)
    return model


def train(docs: DataFrame) -> Model:
    """The network, fitted on all different texts, and the words of all documents by class.

    Each block of texts sends the counts of its words; they are whole numbers and
    summed by word, so that the model does not depend on how the rows are dealt.
    What is gathered grows with blocks and different words; what the driver gets
    does not.
    """
    spark = docs.sparkSession
    folder = f"{ensure_checkpoint_dir(spark)}/likelihood-{uuid.uuid4().hex}"
    _blocks(docs).write.option("compression", "zstd").option("parquet.block.size", 16 << 20).parquet(f"{folder}/blocks")
    blocks = spark.read.schema("tokens long, hashes binary, many binary, lengths binary, flat binary, words string").parquet(f"{folder}/blocks")
    gate = _network(blocks, folder).folded()
    shared = spark.sparkContext.broadcast(gate)
    schema = ", ".join(f"{c} long" for c in ("id", "n", *(f"c{k}" for k in range(CLASSES))))
    counts = blocks.mapInArrow(_counter(shared), schema)
    counts = cut(counts.groupBy("id").agg(*[F.sum(c).alias(c) for c in counts.columns[1:]]))
    gone = spark._jvm.org.apache.hadoop.fs.Path(folder)
    gone.getFileSystem(spark._jsc.hadoopConfiguration()).delete(gone, True)
    return Model(gate) if counts.isEmpty() else _words(counts, gate)


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, n_tokens, log_likelihood (the sum over its tokens), per_token of every row, over the whole text.

    Null and empty texts have no tokens and score 0. Windows do not reach into
    other documents, so equal texts get equal scores; an empty table gives an
    empty result; other columns are ignored.
    """
    rare = model.rare
    shared = docs.sparkSession.sparkContext.broadcast(Model(model.gate, model.ids, model.shares, model.other, model.totals))
    kinds = {"u": pa.int64(), "doc_id": pa.int64(), "n_tokens": pa.int64(), "total": pa.float64(), "id": pa.int64(), "around": pa.int64()}

    def table(n: int, **cols) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(cols[c], kind) if c in cols else pa.nulls(n, kind) for c, kind in kinds.items()], names=list(kinds))

    def run(batches):
        """A row a document, and one for each of its tokens whose word is not held but may be kept."""
        model = shared.value
        for number, rows, docs in _documents(batches, model.gate, key="row"):
            flat, at = laid_out(docs)
            lp, held = model.log_probability(number, flat, at)
            n = np.array([len(d) for d in docs], np.int64)
            total = np.zeros(len(n))
            total[n > 0] = np.add.reduceat(lp, (np.cumsum(n) - n)[n > 0]) if len(lp) else 0.0
            u = np.array([r["u"] for r in rows], np.int64)
            yield table(len(u), u=u, doc_id=[r["doc_id"] for r in rows], n_tokens=n, total=total)
            if far:
                mine = at[~held]
                yield table(len(mine), u=np.repeat(u, n)[~held], id=np.array(number.ids)[flat[mine]], around=packed(np.array(number.inputs)[flat], mine))

    def gains(batches):
        for batch in batches:
            u, ids, around, *classes = (batch.column(k).to_numpy() for k in range(batch.num_columns))
            yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(shared.value.gain(around, ids, np.stack(classes, axis=1)))], names=["of", "gain"])

    far = rare is not None
    keyed = docs.select(F.struct((F.monotonically_increasing_id() if far else F.lit(0).cast("long")).alias("u"), "doc_id").alias("row"), "text")
    done = keyed.mapInArrow(run, "u long, doc_id long, n_tokens long, total double, id long, around long")
    if far:
        done = cut(done)  # row numbers must stay as they are
        found = done.where("id is not null").join(rare, F.col("id") == F.col("rare_id")).select("u", "id", "around", *[c for c in rare.columns if c != "rare_id"])
        of = found.mapInArrow(gains, "of long, gain double").groupBy("of").agg(F.sum(F.round("gain", 9).cast("decimal(30,9)")).cast("double").alias("gain"))
        done = done.where("id is null").join(of, F.col("u") == F.col("of"), "left").withColumn("total", F.col("total") + F.coalesce("gain", F.lit(0.0)))
    total = F.round("total", 6)
    return done.select("doc_id", "n_tokens", total.alias("log_likelihood"), (total / F.greatest(F.lit(1), "n_tokens")).alias("per_token"))
