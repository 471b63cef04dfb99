"""Byte-level BPE encoding and decoding with a pair occurrence index.

The pieces of a block of texts that are not yet known are laid out one after the
other; an index maps each adjacent pair of symbols to all its positions. Ranks
that occur are taken in ascending order; all positions of a pair are merged from
left to right, and the lists of the pairs beside them are brought up to date.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import sys
import types

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from grovewalk.llm.common import rows_of

#: Bytes of pieces, with their ids, that are kept; beyond, the store starts anew. It changes no result.
STORE_BYTES = 160_000_000
#: What a kept piece takes besides a byte a character and eight an id.
PIECE_BYTES = 170
#: Pieces are indexed together up to about so many bytes.
BLOCK_BYTES = 1_000_000

#: Pairs of ids are keyed as one number; ids are smaller than two to this power.
PAIR_SHIFT = 24

# How the vocabulary file writes bytes as printable characters, and
# the pattern that cuts texts into pieces.
PRINTABLE = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""


def byte_characters() -> dict[str, int]:
    rest = [b for b in range(256) if b not in set(PRINTABLE)]
    return {chr(b): b for b in PRINTABLE} | {chr(256 + i): b for i, b in enumerate(rest)}


class PairIndexBpe:
    """Encoder and decoder for a tokenizer file with a byte-level BPE model."""

    def __init__(self, spec: dict):
        of = byte_characters()
        vocab = spec["model"]["vocab"]
        self.bytes_of = {i: bytes(of[c] for c in token) for token, i in vocab.items()}
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.bytes_of |= {i: s.encode() for s, i in self.special.items()}
        self.byte_id = [0] * 256
        for i, b in self.bytes_of.items():
            if len(b) == 1 and i not in self.special.values():
                self.byte_id[b[0]] = i
        pairs = (m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"])
        self.pair_of = [(vocab[a], vocab[b], vocab[a + b]) for a, b in pairs]
        self.ranks = {(left << PAIR_SHIFT) | right: rank for rank, (left, right, _) in enumerate(self.pair_of)}
        self.cut_pieces = regex.compile(PATTERN).findall
        self.cut_special = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")").split if self.special else None
        self.one = list(range(max(self.bytes_of) + 1))  # the same object for an id in all pieces
        self.known: dict[str, tuple[int, ...]] = {}
        self.held_bytes = 0

    def merge(self, pieces: list[bytes]) -> list[tuple[int, ...]]:
        """The ids of each piece, by one index over all of them."""
        ids: list[int] = []
        for p in pieces:
            ids += map(self.byte_id.__getitem__, p)
            ids.append(-1)  # no pair spans two pieces
        n, rank_of, pair_of = len(ids), self.ranks.get, self.pair_of
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        places: dict[int, list[int]] = {}  # by rank; a pair without a rank is never merged
        for i, rank in enumerate(map(rank_of, [(a << PAIR_SHIFT) | b for a, b in zip(ids, ids[1:])])):
            if rank is not None:
                places.setdefault(rank, []).append(i)
        active = list(places)
        heapq.heapify(active)
        while active:
            rank = heapq.heappop(active)
            left, right, merged = pair_of[rank]
            for i in sorted(places.pop(rank)):
                j = after[i]
                if ids[i] != left or j >= n or ids[j] != right:
                    continue
                ids[i], ids[j] = merged, -2
                after[i] = k = after[j]
                h = before[i]
                if k < n:
                    before[k] = i
                    new = rank_of((merged << PAIR_SHIFT) | ids[k])
                    if new is not None:
                        if new in places:
                            places[new].append(i)
                        else:
                            places[new] = [i]
                            heapq.heappush(active, new)
                if h >= 0:
                    new = rank_of((ids[h] << PAIR_SHIFT) | merged)
                    if new is not None:
                        if new in places:
                            places[new].append(h)
                        else:
                            places[new] = [h]
                            heapq.heappush(active, new)
        out, now, one = [], [], self.one
        for x in ids:
            if x >= 0:
                now.append(one[x])
            elif x == -1:
                out.append(tuple(now))
                now = []
        return out

    def pieces(self, text: str) -> list[str]:
        if self.cut_special is None or not any(s in text for s in self.special):
            return self.cut_pieces(text)
        return [p for part in self.cut_special(text) for p in ([part] if part in self.special else self.cut_pieces(part))]

    def learn(self, pieces: set[str]) -> None:
        """Index and merge the pieces that are not known yet."""
        new = [p for p in pieces if p not in self.known]
        for p in (p for p in new if p in self.special):
            self.known[p] = (self.special[p],)
        new = [p for p in new if p not in self.special]
        start = 0
        while start < len(new):
            end, size = start, 0
            while end < len(new) and (end == start or size < BLOCK_BYTES):
                size += len(new[end])
                end += 1
            merged = self.merge([p.encode() for p in new[start:end]])
            self.known.update(zip(new[start:end], merged))
            self.held_bytes += PIECE_BYTES * len(merged) + size + 8 * sum(map(len, merged))
            start = end

    def encode_batch(self, texts: list[str]) -> list[list[int]]:
        if self.held_bytes > STORE_BYTES:
            self.known.clear()
            self.held_bytes = 0
        out, cut = [], [self.pieces(t) for t in texts]
        self.learn({p for pieces in cut for p in pieces})
        for pieces in cut:
            ids: list[int] = []
            for p in map(self.known.__getitem__, pieces):
                ids += p
            out.append(ids)
        return out

    def decode(self, ids) -> str:
        return b"".join(map(self.bytes_of.__getitem__, ids)).decode("utf-8", "replace")


def shared_codec(spec: dict) -> PairIndexBpe:
    """The codec of this Python process: later tasks of a worker find the pieces that earlier ones have merged. It changes no result."""
    kept = sys.modules.setdefault("_bpe_codecs", types.ModuleType("_bpe_codecs")).__dict__
    name = spec["digest"]
    if name not in kept:
        for other in [k for k in kept if k.startswith("sha256:")]:
            del kept[other]  # one tokenizer at a time
        kept[name] = PairIndexBpe(spec)
    return kept[name]


def read_spec(path: str) -> dict:
    with open(path, encoding="utf-8") as f:
        text = f.read()
    return json.loads(text) | {"digest": "sha256:" + hashlib.sha256(text.encode()).hexdigest()}


def _coder(spec: dict, add):
    """An Arrow mapper; add(codec, ids) gives the further columns of a slice."""

    def run(batches):
        codec = shared_codec(spec)
        for part, (texts,) in rows_of(batches, ("text",), 128):
            yield add(codec, part, codec.encode_batch([t or "" for t in texts]))

    return run


def _both(codec: PairIndexBpe, part: pa.RecordBatch, rows: list[list[int]]) -> pa.RecordBatch:
    decoded = pa.array([codec.decode(ids) for ids in rows], pa.string())
    return pa.RecordBatch.from_arrays([part.column(0), pa.array(rows, pa.list_(pa.int32())), decoded], names=["doc_id", "ids", "decoded"])


def _digests(codec: PairIndexBpe, part: pa.RecordBatch, rows: list[list[int]]) -> pa.RecordBatch:
    number = codec.__dict__.setdefault("number", [str(i) for i in range(max(codec.bytes_of) + 1)])
    sha = [hashlib.sha256(",".join(map(number.__getitem__, ids)).encode()).hexdigest() for ids in rows]
    back = [hashlib.sha256(codec.decode(ids).encode()).hexdigest() for ids in rows]
    return pa.RecordBatch.from_arrays([part.column(0), pa.array([len(r) for r in rows], pa.int64()), pa.array(sha), pa.array(back)], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])


def encode_decode(docs: DataFrame, tokenizer_path: str) -> DataFrame:
    """doc_id, ids, decoded of every row: the whole text (null: empty) encoded, and the ids decoded again.

    The file's special tokens in a text are single ids. Empty texts have no id.
    Equal rows give equal rows; an empty table an empty result; other columns are
    ignored. The tokenizer file is read on the driver.
    """
    return docs.select("doc_id", "text").mapInArrow(_coder(read_spec(tokenizer_path), _both), "doc_id long, ids array<int>, decoded string")


def token_digests(docs: DataFrame, tokenizer_path: str) -> DataFrame:
    """encode_decode() with counts and digests in place of the ids and the text."""
    return docs.select("doc_id", "text").mapInArrow(_coder(read_spec(tokenizer_path), _digests), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def decode_ids(tokens: DataFrame, tokenizer_path: str, ids: str = "ids") -> DataFrame:
    """The rows of tokens with a column text decoded from their ids (null: null). A column text of tokens gives way."""
    spec = read_spec(tokenizer_path)
    kept = [c for c in tokens.columns if c != "text"]

    def run(batches):
        codec = shared_codec(spec)
        for part, (rows,) in rows_of(batches, (ids,), 128):
            yield part.append_column("text", pa.array([None if r is None else codec.decode(r) for r in rows], pa.string()))

    from pyspark.sql import types as T

    fields = [tokens.schema[c] for c in kept]
    return tokens.select(*kept).mapInArrow(run, T.StructType([*fields, T.StructField("text", T.StringType())]))
