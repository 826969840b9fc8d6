"""N-best segmentation of whole texts over the lattice of a SentencePiece model's pieces, and decoding.

A path's score is the sum of its pieces' scores in the model file. No piece holds a space mark except at its start and none
holds a line feed, so the lattice of a text is a chain of independent word lattices. Forward Viterbi scores of a word's
lattice are exact heuristics for the backward A* search that lists its best paths in order. For all new words of a batch
the forward and backward passes run at once on arrays, which gives each word's best path and how far its second falls
behind. The n best paths of a text differ from its best one only in the n - 1 words with the least such gaps, so A* is
run for those words and their lists are merged.
"""

from __future__ import annotations

import heapq
import re
import zlib
from array import array
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import claim_memory, load, no_cycle_search, release_memory, sliced
from .shingles import mix

SPACE, N_BEST, BATCH_BYTES = "▁", 4, 1 << 20
WORDS = re.compile(f"{SPACE}*[^{SPACE}\n]+|{SPACE}+|\n").findall
#: Words longer than this are searched one by one.
LONG = 40
SCHEMA = "doc_id long, n_pieces long, score double, ids_crc32 long, nbest_scores array<double>, nbest_pieces array<long>, nbest_crc32 array<long>, round_trip boolean"
#: Bytes of a worker's memories of words; of those of a stage, whose executors hold what other stages left.
MEMORY, STAGE_MEMORY = 104 << 20, 40 << 20
#: Bytes that a word or a list takes in a table beside its characters, and one path of a list.
ENTRY, LIST_ENTRY = 320, 130
_BASE = np.uint64(0x9E3779B97F4A7C15)


def marked(text: str) -> str:
    """Text as the model sees it: a space in front, spaces as marks."""
    return SPACE + text.replace(" ", SPACE) if text else ""


class Pieces:
    def __init__(self, name: str):
        import os

        from robust_spread import _tokenizer_assets
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=name if os.path.isabs(name) else _tokenizer_assets.path(name))
        n = model.get_piece_size()
        for probe in ("a  b ", " ﬁ Ⅷ e\u0301", "x\n\ny\t\u3000z"):
            if model.normalize(probe) != marked(probe):
                raise ValueError("the model rewrites texts before it cuts them")
        #: Ids take 16 bits where all fit.
        self.kind = "<u2" if n <= 1 << 16 else "<u4"
        self.width = np.dtype(self.kind).itemsize
        #: A character without a piece goes as its UTF-8 bytes at the cost of one piece beyond the vocabulary; the model
        #: file's placeholder scores of pieces that are only space marks count as much.
        self.unknown = -float(n)
        self.score: dict[str, float] = {}
        self.id: dict[str, int] = {}
        self.text: list[bytes] = [b""] * n
        self.byte = [0] * 256
        for i in range(n):
            p = model.id_to_piece(i)
            if model.is_byte(i):
                self.byte[int(p[3:5], 16)] = i
                self.text[i] = bytes([int(p[3:5], 16)])
            elif not (model.is_control(i) or model.is_unknown(i) or model.is_unused(i)):
                if SPACE in p[1:] and p.strip(SPACE) or "\n" in p[1:]:
                    raise ValueError("a piece spans words")
                self.score[p], self.id[p] = max(model.get_score(i), self.unknown), i
                self.text[i] = p.replace(SPACE, " ").encode()
        for b in range(128):  # of one byte: a piece like others
            if chr(b) not in self.id:
                self.id[chr(b)], self.score[chr(b)] = self.byte[b], self.unknown
        self.longest = max(map(len, self.id))
        names = sorted(self.id)
        hashes = np.array([self._hash_one(p) for p in names], np.uint64)
        order = np.argsort(hashes)
        self.hashes = hashes[order]
        if len(np.unique(self.hashes)) < len(self.hashes):
            raise ValueError("two pieces share a hash")
        self.scores = np.array([self.score[p] for p in names])[order]
        self.ids = np.array([self.id[p] for p in names], np.int32)[order]
        self.maybe = np.zeros(1 << 20, bool)
        self.maybe[(self.hashes & np.uint64((1 << 20) - 1)).astype(np.int64)] = True

    @staticmethod
    def _hash_one(p: str) -> int:
        h = 0
        for c in mix(np.array([ord(x) for x in p], np.uint64) + np.uint64(1)).tolist():
            h = (h * int(_BASE) + c) & 0xFFFFFFFFFFFFFFFF
        return h

    def edges(self, word: str, at: int) -> Iterator[tuple[int, float]]:
        """(start, score) of the pieces that end at place at; a character without a piece is an edge of its own."""
        some = False
        for k in range(max(0, at - self.longest), at):
            s = self.score.get(word[k:at])
            if s is not None:
                some = some or k == at - 1
                yield k, s
        if not some:
            yield at - 1, self.unknown

    def ids_of(self, word: str, cuts: list[int]) -> list[int]:
        out = []
        for a, b in zip(cuts, cuts[1:], strict=False):
            i = self.id.get(word[a:b])
            out += [i] if i is not None else [self.byte[x] for x in word[a:b].encode()]
        return out

    def n_best(self, word: str, n: int) -> list[tuple[float, bytes]]:
        """(score, ids) of the n best paths, best first; of equal ones that with the longer last piece.

        Memory is in proportion to the word: a long word's edges are made again when a path comes to a place, a path is a chain
        of numbers, and of the ways to go on only the best one and the next best after one taken wait in the queue.
        """
        best = array("d", bytes(8 * (len(word) + 1)))
        into: list[list[tuple[int, float]]] = [[]]
        for at in range(1, len(word) + 1):
            edges = list(self.edges(word, at))
            best[at] = max([best[k] + s for k, s in edges])
            if len(word) <= LONG:
                into.append(edges)
        # from the end backwards: what a path has cost so far plus the best score up to its place is its exact total
        places, parents = array("q", [len(word)]), array("q", [-1])
        ways: dict[int, list[tuple[float, int, float]]] = {}

        def ways_to(at: int) -> list[tuple[float, int, float]]:
            found = ways.get(at)
            if found is None:
                if len(ways) > 4096:
                    ways.clear()
                edges = into[at] if len(word) <= LONG else self.edges(word, at)
                found = ways[at] = sorted([(-(s + best[k]), k, s) for k, s in edges])
            return found

        # (minus the total, start of the edge taken, turn, number of the path so far, its score, rank of the edge)
        queue, turn, out = [], 0, []

        def push(path: int, done: float, rank: int) -> None:
            nonlocal turn
            options = ways_to(places[path])
            if rank < len(options):
                low, k, _ = options[rank]
                heapq.heappush(queue, (low - done, k, turn, path, done, rank))
                turn += 1

        push(0, 0.0, 0)
        while queue and len(out) < n:
            _, k, _, path, done, rank = heapq.heappop(queue)
            push(path, done, rank + 1)
            done += ways_to(places[path])[rank][2]
            places.append(k)
            parents.append(path)
            if k:
                push(len(places) - 1, done, 0)
            else:
                cuts, at = [], len(places) - 1
                while at >= 0:
                    cuts.append(places[at])
                    at = parents[at]
                out.append((done, np.array(self.ids_of(word, cuts), self.kind).tobytes()))
        return out

    def firsts(self, words: list[str]) -> list[tuple[float, float, bytes]]:
        """(best score, gap to the second best, ids of the best) of each word, short ones all at once."""
        out: list = [None] * len(words)
        order = sorted((i for i, w in enumerate(words) if len(w) <= LONG and w), key=lambda i: -len(words[i]))
        for low in range(0, len(order), 3_000):
            some = order[low : low + 3_000]
            for i, x in zip(some, self._short([words[i] for i in some]), strict=True):
                out[i] = x
        for i, w in enumerate(words):
            if out[i] is None:
                two = self.n_best(w, 2)
                out[i] = (two[0][0], two[0][0] - two[1][0] if len(two) > 1 else np.inf, two[0][1])
        return out

    def _short(self, words: list[str]) -> list[tuple[float, float, bytes] | None]:
        """The same for words of at most LONG characters, longest first; None where a character has no piece."""
        size = np.array([len(w) for w in words])
        n, most = len(words), int(size[0])
        points = np.frombuffer("".join(words).encode("utf-32-le"), "<u4").astype(np.uint64)
        start = np.cumsum(size) - size
        score = np.full((most + 1, min(most, self.longest) + 1, n), -np.inf)  # [end, length, word]
        ids = np.zeros(score.shape, np.int32)
        active = np.searchsorted(-size, -np.arange(most + 1), side="right")  # words at least so long
        with np.errstate(over="ignore"):
            c = mix(points + np.uint64(1))
            for end in range(1, most + 1):
                m = int(active[end])
                h, power = np.zeros(m, np.uint64), np.uint64(1)
                for k in range(1, min(end, self.longest) + 1):
                    h = h + c[start[:m] + end - k] * power
                    power = power * _BASE
                    hit = np.flatnonzero(self.maybe[(h & np.uint64((1 << 20) - 1)).astype(np.int64)])
                    at = np.minimum(np.searchsorted(self.hashes, h[hit]), len(self.hashes) - 1)
                    ok = self.hashes[at] == h[hit]
                    score[end, k, hit[ok]] = self.scores[at[ok]]
                    ids[end, k, hit[ok]] = self.ids[at[ok]]
        left = np.full((most + 1, n), -np.inf)
        left[0] = 0
        chosen = np.zeros((most + 1, n), np.int8)
        for end in range(1, most + 1):
            m = int(active[end])
            for k in range(min(end, self.longest), 0, -1):  # of equal paths the one with the longer last piece
                s = left[end - k, :m] + score[end, k, :m]
                better = s > left[end, :m]
                left[end, :m][better] = s[better]
                chosen[end, :m][better] = k
        right = np.full((most + 1, n), -np.inf)
        right[size, np.arange(n)] = 0
        for end in range(most, 0, -1):
            m = int(active[end])
            for k in range(1, min(end, self.longest) + 1):
                np.maximum(right[end - k, :m], right[end, :m] + score[end, k, :m], out=right[end - k, :m])
        on = np.zeros(score.shape[:2] + (n,), bool)
        path = np.full((most, n), -1, np.int32)
        place, step, each = size.copy(), 0, np.arange(n)
        while True:
            live = np.flatnonzero((place > 0) & np.isfinite(left[place, each]))
            if not len(live):
                break
            p = place[live]
            k = chosen[p, live]
            on[p, k, live] = True
            path[step, live] = ids[p, k, live]
            place[live] = p - k
            step += 1
        total = left[size, each]
        second = np.full(n, -np.inf)
        for end in range(1, most + 1):
            m = int(active[end])
            for k in range(1, min(end, self.longest) + 1):
                through = left[end - k, :m] + score[end, k, :m] + right[end, :m]
                through[on[end, k, :m]] = -np.inf
                np.maximum(second[:m], through, out=second[:m])
        steps = (path >= 0).sum(axis=0)
        flat = path[:step][::-1].T
        data = np.ascontiguousarray(flat[flat >= 0].astype(self.kind)).tobytes()
        ends = (self.width * np.cumsum(steps)).tolist()
        gaps = np.where(np.isfinite(second), total - second, np.inf)
        return [(t, g, data[e - self.width * s : e]) if np.isfinite(t) else None for t, g, e, s in zip(total.tolist(), gaps.tolist(), ends, steps.tolist(), strict=True)]

    def decode(self, ids: np.ndarray | list[int]) -> str:
        """Text of ids; bytes that are no UTF-8 give replacement characters."""
        text = b"".join(map(self.text.__getitem__, ids if isinstance(ids, list) else ids.tolist())).decode("utf-8", "replace")
        return text[1:] if text.startswith(" ") else text


@lru_cache(maxsize=2)
def pieces(name: str) -> Pieces:
    return Pieces(name)


class Segmenter:
    """Segments texts with memories of words of so many bytes, about: those seen once are forgotten first."""

    def __init__(self, name: str, most: int = MEMORY):
        self.pieces, self.most_young, self.most_old, self.most_lists = pieces(name), most * 3 // 10, most * 11 // 20, most * 3 // 20
        self.young: dict = {}
        self.old: dict = {}
        self.lists: dict[tuple[str, int], list] = {}
        self.young_bytes = self.old_bytes = self.list_bytes = 0

    def _list(self, word: str, n: int) -> list[tuple[float, bytes]]:
        found = self.lists.get((word, n))
        if found is None:
            if self.list_bytes > self.most_lists:
                self.lists, self.list_bytes = {}, 0
            found = self.lists[word, n] = self.pieces.n_best(word, n)
            self.list_bytes += ENTRY + LIST_ENTRY * len(found) + (2 + self.pieces.width * len(found)) * len(word)
        return found

    def _bytes(self, words: Iterable[str]) -> int:
        """About what the words and their best paths take."""
        sizes = list(map(len, words))
        return ENTRY * len(sizes) + (2 + self.pieces.width) * sum(sizes)

    def _learn(self, missing: set[str]) -> None:
        again = missing.intersection(self.young)
        moved = self._bytes(again)
        if self.old_bytes + moved > self.most_old:
            self.old, self.old_bytes = {}, 0
        self.old_bytes += moved
        for w in again:
            self.old[w] = self.young.pop(w)
        self.young_bytes -= moved
        if self.young_bytes > self.most_young:
            self.young, self.young_bytes = {}, 0
        new = list(missing.difference(again))
        self.young_bytes += self._bytes(new)
        self.young.update(zip(new, self.pieces.firsts(new), strict=True))

    def __call__(self, texts: list[str], n: int = N_BEST) -> list[list[tuple[float, bytes]]]:
        """The n best paths of each text: (score, ids as little-endian 16-bit numbers); one empty path for an empty text."""
        with no_cycle_search():
            return self._paths(texts, n)

    def _paths(self, texts: list[str], n: int) -> list[list[tuple[float, bytes]]]:
        parts = [WORDS(marked(x)) for x in texts]
        flat = [w for p in parts for w in p]
        got = list(map(self.old.get, flat))
        missing = [i for i, x in enumerate(got) if x is None]
        if missing:
            names = [flat[i] for i in missing]
            self._learn(set(names))
            for i, w in zip(missing, names, strict=True):
                x = self.old.get(w)
                got[i] = self.young[w] if x is None else x
        score, gap, ids = zip(*got, strict=True) if got else ((), (), ())
        scores, gaps, joined = np.array(score), np.array(gap), b"".join(ids)
        edge = np.concatenate(([0], np.cumsum(np.fromiter(map(len, ids), np.int64, len(ids)))))
        out, at = [], 0
        for p in parts:
            end = at + len(p)
            g = gaps[at:end]
            near = np.argpartition(g, n - 2)[: n - 1] if len(g) > n - 1 > 0 else np.arange(len(g))
            # (loss, choice per word): merged word by word, n kept
            kept: list[tuple[float, tuple]] = [(0.0, ())]
            for i in near.tolist() if n > 1 else []:
                if not np.isfinite(g[i]):
                    continue
                options = self._list(p[i], n)
                grown = [(loss + options[0][0] - s, (*c, (i, ids)) if j else c) for loss, c in kept for j, (s, ids) in enumerate(options)]
                kept = heapq.nsmallest(n, grown, key=lambda x: x[0])
            total, paths, low, high = float(scores[at:end].sum()), [], int(edge[at]), int(edge[end])
            for loss, choice in kept:
                spliced, done = [], low
                for i, x in sorted(choice):
                    spliced += [joined[done : edge[at + i]], x]
                    done = edge[at + i + 1]
                paths.append((total - loss, b"".join([*spliced, joined[done:high]])))
            out.append(paths)
            at = end
        return out


@lru_cache(maxsize=2)
def segmenter(name: str, most: int = MEMORY) -> Segmenter:
    return Segmenter(name, most)


def _forget() -> None:
    segmenter.cache_clear()
    pieces.cache_clear()


def _digest(batches: Iterable[pa.RecordBatch], name: str, n: int, most: int) -> Iterator[pa.RecordBatch]:
    claim_memory("words", _forget)
    seg = segmenter(name, most)
    for batch in sliced(batches, "text", BATCH_BYTES):
        texts = [x or "" for x in batch.column("text").to_pylist()]
        paths = seg(texts, n)
        first = [p[0] for p in paths]
        same = [seg.pieces.decode(np.frombuffer(p[1], seg.pieces.kind)) == x.replace(SPACE, " ") for p, x in zip(first, texts, strict=True)]
        crcs = [[zlib.crc32(ids) for _, ids in p] for p in paths]
        yield pa.RecordBatch.from_arrays(
            [batch.column("doc_id").cast(pa.int64()), pa.array([len(p[1]) // seg.pieces.width for p in first], pa.int64()), pa.array([p[0] for p in first]), pa.array([c[0] for c in crcs], pa.int64()), pa.array([[s for s, _ in p] for p in paths], pa.list_(pa.float64())), pa.array([[len(x) // seg.pieces.width for _, x in p] for p in paths], pa.list_(pa.int64())), pa.array(crcs, pa.list_(pa.int64())), pa.array(same)],
            ["doc_id", "n_pieces", "score", "ids_crc32", "nbest_scores", "nbest_pieces", "nbest_crc32", "round_trip"],
        )
    release_memory()


def segment(docs: DataFrame, name: str = "piece_bpe_32k.model", n: int = N_BEST, most: int = MEMORY) -> DataFrame:
    """doc_id, n_pieces, score, ids_crc32 of the best path, the same of all n best, and whether decoding gives the text back.

    CRCs are of ids as little-endian 16-bit numbers. Null counts as empty, with one path of no pieces. A text holds fewer
    paths if its lattice does. A space mark in a text reads as a space, and so decodes to one. Of equal scores the order is
    fixed by the words. Rows that repeat an id are rows of their own; other columns are not read.
    """
    return docs.select("doc_id", "text").mapInArrow(lambda b: _digest(b, name, n, most), SCHEMA)


def _encode(batches: Iterable[pa.RecordBatch], name: str, n: int) -> Iterator[pa.RecordBatch]:
    claim_memory("words", _forget)
    seg = segmenter(name)
    for batch in sliced(batches, "text", BATCH_BYTES):
        paths = seg([x or "" for x in batch.column("text").to_pylist()], n)
        rows = [(d, r + 1, s, np.frombuffer(ids, seg.pieces.kind).astype(np.int32)) for d, p in zip(batch.column("doc_id").to_pylist(), paths, strict=True) for r, (s, ids) in enumerate(p)]
        if rows:
            d, r, s, ids = zip(*rows, strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(d, pa.int64()), pa.array(r, pa.int32()), pa.array(s), pa.array(ids, pa.list_(pa.int32()))], ["doc_id", "rank", "score", "ids"])


def encode(docs: DataFrame, name: str = "piece_bpe_32k.model", n: int = N_BEST) -> DataFrame:
    """doc_id, rank, score, ids: a row per path, best first."""
    return docs.select("doc_id", "text").mapInArrow(lambda b: _encode(b, name, n), "doc_id long, rank int, score double, ids array<int>")


def decode(paths: DataFrame, name: str = "piece_bpe_32k.model") -> DataFrame:
    """doc_id, rank, text of paths (doc_id, rank, ids)."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = pieces(name)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("rank"), pa.array([p.decode(x or []) for x in b.column("ids").to_pylist()])], ["doc_id", "rank", "text"])

    return paths.select("doc_id", "rank", "ids").mapInArrow(run, "doc_id long, rank int, text string")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage, the last: what segment() returns, a row for each row of docs."""
    return segment(docs, most=STAGE_MEMORY)


def op4_piece_nbest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """segment() on all documents, with their whole texts: the N_BEST best paths of each."""
    return segment(load(spark, sf_dir, "documents"))
