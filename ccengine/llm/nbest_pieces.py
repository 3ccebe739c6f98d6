"""N-best SentencePiece segmentation and decoding.

The lattice of a text holds every vocabulary piece that matches at a place, and the bytes of
characters that no piece of one character covers. Forward Viterbi scores of its positions
are the exact distance still to go for an A-star search that walks backwards from the end,
so hypotheses leave its queue in the order of their total scores.

No piece of the vocabulary has a space mark after another character (this is checked when a
model is loaded), so the lattice is a chain of small ones, one a word. A forward pass gives
each word's best segmentation and how far its second is behind (remembered from word to
word); the N best of a whole text can differ from the best only in the N - 1 words with the
smallest such distance, and those are searched. The result is that of a search over the
whole lattice.
"""

from __future__ import annotations

import heapq
import re
import string
from array import array
from collections.abc import Iterator
from dataclasses import dataclass

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ccengine.llm.memory import give_back
from ccengine.llm.text import added_names, numbered, place

MARK = "▁"
MODEL = "/opt/tokenizers/piece_bpe_32k.model"
REMEMBERED, BYTE_PENALTY = 600_000, 10.0


@dataclass(frozen=True)
class Vocabulary:
    """What segmentation needs of a model.

    prefixes maps each prefix of a piece to (id, score) or None; trie is the same as nested
    dicts of characters, each to (next dict, (id, score) or None, score), so that a step is one look-up;
    surface has the bytes of each id.
    """

    prefixes: dict[str, tuple[int, float] | None]
    byte_ids: tuple[int, ...]
    byte_score: float
    surface: tuple[bytes, ...]
    split: str
    trie: dict


def load_vocabulary(path: str = MODEL) -> Vocabulary:
    """Read a SentencePiece model with byte fallback; scores of bytes are below every piece's."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    n = sp.get_piece_size()
    pieces = {sp.id_to_piece(i): i for i in range(n) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))}
    if any(MARK in p.lstrip(MARK) for p in pieces):
        raise ValueError("a piece has a space mark inside; words can't be segmented apart")
    byte_ids = tuple(next((i for i in range(n) if sp.is_byte(i) and sp.id_to_piece(i) == f"<0x{b:02X}>"), -1) for b in range(256))
    if -1 in byte_ids:
        raise ValueError("the model has no byte fallback")
    prefixes: dict[str, tuple[int, float] | None] = {}
    for p, i in pieces.items():
        for k in range(1, len(p)):
            prefixes.setdefault(p[:k], None)
        prefixes[p] = (i, sp.get_score(i))
    split = splitter_for(pieces)
    trie: dict = {}
    for p, i in pieces.items():
        node = trie
        for c in p:
            node = node.setdefault(c, {})
        node[0] = (i, sp.get_score(i))
    surface = [b""] * n
    for p, i in pieces.items():
        surface[i] = p.replace(MARK, " ").encode()
    for b, i in enumerate(byte_ids):
        surface[i] = bytes([b])
    return Vocabulary(prefixes, byte_ids, min(sp.get_score(i) for i in pieces.values()) - BYTE_PENALTY, tuple(surface), split, _packed(trie))


def _packed(node: dict, leaf: dict = {}) -> dict:  # noqa: B006
    """The trie of a Vocabulary from nested dicts with (id, score) at 0; all leaves are one dict."""
    return {c: (_packed(x), p := x.get(0), p[1] if p else 0.0) for c, x in node.items() if c != 0} or leaf


def splitter_for(pieces: dict[str, int]) -> str:
    """Pattern of the small lattices a text falls apart into.

    A place between two characters is a border if no piece spans it. The pattern uses these:
    before a run of space marks; around a line end, if no piece has one; and after a leading
    run of letters, before a mark of punctuation that no piece has after a letter.
    """
    lone = "" if any("\n" in p for p in pieces) else "\n"
    marks = set(string.punctuation)
    joined = {y for p in pieces for x, y in zip(p, p[1:], strict=False) if x.isalpha()}
    after = "".join(map(re.escape, sorted(marks - joined)))
    first = [rf"{MARK}*[^\W\d_]++(?=[{after}])"] if after else []
    return "|".join([*first, f"{MARK}+[^{MARK}{lone}]*", f"[^{MARK}{lone}]+", *([lone] if lone else [])])


def lattice(word: str, v: Vocabulary) -> list[list[tuple[int, float, tuple[int, ...]]]]:
    """For each end position, (start, score, ids) of what ends there."""
    n, get, miss = len(word), v.prefixes.get, ()
    ends: list[list[tuple[int, float, tuple[int, ...]]]] = [[] for _ in range(n + 1)]
    for i in range(n):
        one = False
        for j in range(i + 1, n + 1):
            p = get(word[i:j], miss)
            if p is miss:
                break
            if p is not None:
                ends[j].append((i, p[1], (p[0],)))
                one |= j == i + 1
        if not one:
            raw = tuple(v.byte_ids[b] for b in (" " if word[i] == MARK else word[i]).encode())
            ends[i + 1].append((i, v.byte_score * len(raw), raw))
    return ends


def n_best(word: str, v: Vocabulary, n: int) -> list[tuple[float, tuple[int, ...]]]:
    """The n best segmentations as (score, ids), best first; ties in the order of discovery from the end."""
    ends, size = lattice(word, v), len(word)
    ahead = [0.0] * (size + 1)
    for j in range(1, size + 1):
        ahead[j] = max([ahead[i] + s for i, s, _ in ends[j]])
    queue: list[tuple] = [(-ahead[size], 0, size, 0.0, ())]
    made, out = 1, []
    while queue and len(out) < n:
        _, _, at, score, tail = heapq.heappop(queue)
        if at == 0:
            ids: list[int] = []
            while tail:
                ids += tail[0]
                tail = tail[1]
            out.append((score, tuple(ids)))
            continue
        for i, s, ids in ends[at]:
            total = score + s
            heapq.heappush(queue, (-(total + ahead[i]), made, i, total, (ids, tail)))
            made += 1
    return out


def best_two(word: str, v: Vocabulary) -> tuple[tuple[int, ...], float, float]:
    """Ids and score of the best segmentation, and how far the second is behind (inf if there is none).

    One forward pass that keeps the two best scores of every position.
    """
    n, low, trie = len(word), float("-inf"), v.trie
    first, second = [low] * (n + 1), [low] * (n + 1)
    come: list[tuple[int, tuple[int, ...]]] = [(0, ())] * (n + 1)
    first[0] = 0.0
    for i in range(n):
        a, b, one, node, j = first[i], second[i], False, trie, i
        for c in word[i:] if i else word:
            if c not in node:
                break
            node, p, cost = node[c]
            j += 1
            if p is None:
                continue
            if j == i + 1:
                one = True
            s = a + cost
            if s > first[j]:
                second[j] = first[j]
                first[j] = s
                come[j] = (i, p)
            elif s > second[j]:
                second[j] = s
            s = b + cost
            if s > second[j]:
                second[j] = s
        if not one:
            raw = tuple(v.byte_ids[x] for x in (" " if word[i] == MARK else word[i]).encode())
            cost = v.byte_score * len(raw)
            s, j = a + cost, i + 1
            if s > first[j]:
                second[j] = first[j]
                first[j] = s
                come[j] = (i, (raw, cost))
            elif s > second[j]:
                second[j] = s
            if b + cost > second[j]:
                second[j] = b + cost
    ids: list[int] = []
    at = n
    while at:
        at, p = come[at]
        if type(p[0]) is int:
            ids.append(p[0])
        else:
            ids.extend(p[0][::-1])
    return tuple(ids[::-1]), first[n], first[n] - second[n]


class Words(dict):
    """Numbers of words already seen, with their best ids, score, length and distance to the second best."""

    def __init__(self, v: Vocabulary, n: int) -> None:
        super().__init__()
        self.v, self.n = v, n

        self.ids: list[bytes] = []
        self.text: list[str] = []
        self.size, self.score, self.gap = array("q"), array("d"), array("d")

    def forget(self, keep: int = 0) -> None:
        """Drop all but the first ``keep`` words (frequent ones come early), so that memory stays bounded."""
        for x in (self.ids, self.text, self.size, self.score, self.gap):
            del x[keep:]
        self.clear()
        self.update(zip(self.text, range(keep), strict=False))

    def __missing__(self, word: str) -> int:
        ids, score, gap = best_two(word, self.v)
        self.ids.append(array("i", ids).tobytes())
        self.text.append(word)
        self.size.append(len(ids))
        self.score.append(score)
        self.gap.append(gap)
        self[word] = k = len(self.ids) - 1
        return k

    def others(self, k: int) -> list[tuple[float, tuple[int, ...]]]:
        """The next best n - 1 segmentations of word k after its best, by A-star search."""
        best = tuple(array("i", self.ids[k]))
        return [x for x in n_best(self.text[k], self.v, self.n) if x[1] != best][: self.n - 1]


def encode(text: str, words: Words, splitter: re.Pattern) -> tuple[bytes, float, list[tuple[float, list[tuple[int, int, tuple[int, ...]]]]]]:
    """Best ids (int32 bytes), their score, and the next best as (score, edits).

    An edit (at, length, ids) puts ids in the place of ``length`` best ids from ``at``. A text
    has a space before it, as the model's dummy prefix; space marks of the text itself become bytes.
    """
    if not text:
        return b"", 0.0, []
    v, n = words.v, words.n
    raw = array("i", [v.byte_ids[b] for b in MARK.encode()]).tobytes()
    chunks: list[bytes] = []
    parts: list[np.ndarray] = []
    score = 0.0
    for k, piece in enumerate(text.split(MARK)):
        line = piece.replace(" ", MARK) if k else MARK + piece.replace(" ", MARK)
        if k:
            chunks.append(raw)
            parts.append(np.array([-1]))
            score += v.byte_score * 3
        found = list(map(words.__getitem__, splitter.findall(line)))
        chunks.append(b"".join(map(words.ids.__getitem__, found)))
        parts.append(np.array(found, np.int64))
    at = np.concatenate(parts)
    own = at >= 0
    score += float(np.frombuffer(words.score)[at[own]].sum())
    best = b"".join(chunks)
    if n < 2:
        return best, score, []
    gaps = np.where(own, np.frombuffer(words.gap)[at], np.inf)
    near = [i for i in _least(gaps, n - 1).tolist() if gaps[i] < np.inf]
    single = sorted((words.score[at[i]] - s, i, r, ids) for i in near for r, (s, ids) in enumerate(words.others(int(at[i]))))[: n - 1]
    mixes = [m for r in range(1, len(single) + 1) for m in combinations(single, r) if len({x[1] for x in m}) == r]
    ranked = sorted(mixes, key=lambda m: (sum(x[0] for x in m), len(m), [x[1:3] for x in m]))[: n - 1]
    ends = np.concatenate([[0], np.cumsum(np.where(own, np.frombuffer(words.size, np.int64)[at], 3))])
    return best, score, [(score - sum(x[0] for x in m), [(int(ends[x[1]]), int(ends[x[1] + 1] - ends[x[1]]), x[3]) for x in sorted(m, key=lambda x: x[1])]) for m in ranked]


def _least(x: np.ndarray, k: int) -> np.ndarray:
    """Positions of the k least values, ties to the first."""
    k = min(k, len(x))
    bound = np.partition(x, k - 1)[k - 1]
    at = np.flatnonzero(x <= bound)
    return at[np.argsort(x[at], kind="stable")[:k]]


class Decoder:
    """Text of ids: pieces with marks as spaces, bytes as they are, without the dummy prefix."""

    def __init__(self, surface: tuple[bytes, ...]) -> None:
        self.bytes = np.frombuffer(b"".join(surface), np.uint8)
        self.size = np.array([len(x) for x in surface], np.int32)
        self.start = (np.cumsum(self.size) - self.size).astype(np.int32)

    def __call__(self, ids: np.ndarray) -> str:
        size = self.size[ids]
        end = np.cumsum(size, dtype=np.int32)
        at = np.repeat(self.start[ids] - end + size, size)
        at += np.arange(len(at), dtype=np.int32)
        return self.bytes[at][1:].tobytes().decode("utf-8", "replace")


def decode(ids: list[int], surface: tuple[bytes, ...]) -> str:
    """Decoder for a single list."""
    return Decoder(surface)(np.array(ids, np.int64))


def with_edits(ids: list[int], edits: list[tuple[int, int, tuple[int, ...]]]) -> list[int]:
    """ids of an n-best entry from the best ids and its edits."""
    out, at = [], 0
    for a, n, new in edits:
        out += ids[at:a] + list(new)
        at = a + n
    return out + ids[at:]




ALTERNATIVES = T.ArrayType(T.StructType([T.StructField("score", T.DoubleType()), T.StructField("edits", T.ArrayType(T.StructType([T.StructField("at", T.IntegerType()), T.StructField("length", T.IntegerType()), T.StructField("ids", T.ArrayType(T.IntegerType()))])))]))


def segment(docs: DataFrame, text: str = "text", n: int = 3, model: str = MODEL, remembered: int = REMEMBERED) -> DataFrame:
    """docs with ids (best piece ids), score, alternatives (the next n - 1 as edits) and decoded.

    decoded is the text that the best ids decode to. The model file is read by the driver;
    tasks get its vocabulary. Null texts count as empty: no ids, score 0. All columns stay,
    whatever their names; added names get underscores if taken. Repeated rows each get their
    row; an empty table gives an empty one.
    """
    v = load_vocabulary(model)
    wide = [*docs.columns, *added_names(docs, "ids", "score", "alternatives", "decoded")]
    text, docs = place(docs, text), numbered(docs)
    names, kinds = docs.columns, docs.schema.fields
    alt = pa.list_(pa.struct([("score", pa.float64()), ("edits", pa.list_(pa.struct([("at", pa.int32()), ("length", pa.int32()), ("ids", pa.list_(pa.int32()))])))]))
    at = names.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, splitter, back_to = Words(v, n), re.compile(v.split), Decoder(v.surface)
        for whole in batches:
            for lo in range(0, whole.num_rows, 512):
                b = whole.slice(lo, 512)
                packed, scores, rest, back = [], [], [], []
                for x in b.column(at):
                    if len(words) > remembered:
                        words.forget(remembered // 4)
                    ids, s, r = encode(x.as_py() or "", words, splitter)
                    packed.append(ids)
                    scores.append(s)
                    rest.append([{"score": q, "edits": [{"at": a, "length": k, "ids": i} for a, k, i in e]} for q, e in r])
                    back.append(back_to(np.frombuffer(ids, np.int32)))
                ends = np.concatenate([[0], np.cumsum([len(p) // 4 for p in packed])]).astype(np.int32)
                ids = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.frombuffer(b"".join(packed), np.int32)))
                yield pa.RecordBatch.from_arrays([*b.columns, ids, pa.array(scores, pa.float64()), pa.array(rest, alt), pa.array(back, pa.string())], names=[*names, "ids", "score", "alternatives", "decoded"])
        del words
        give_back()

    out = T.StructType([*kinds, T.StructField("ids", T.ArrayType(T.IntegerType())), T.StructField("score", T.DoubleType()), T.StructField("alternatives", ALTERNATIVES), T.StructField("decoded", T.StringType())])
    return docs.mapInArrow(run, out).toDF(*wide)


def digest(segmented: DataFrame) -> DataFrame:
    """doc_id, n_pieces, ids_hash, best_score, other_scores and round_trip of segmented documents."""
    return segmented.select("doc_id", F.size("ids").cast("long").alias("n_pieces"), F.xxhash64("ids").alias("ids_hash"), F.col("score").alias("best_score"), F.col("alternatives.score").alias("other_scores"), (F.coalesce("text", F.lit("")) == F.col("decoded")).alias("round_trip"))


def query(spark, d: str) -> DataFrame:
    """Three best segmentations of every document, decoded again."""
    return digest(segment(spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text")))
