"""Token counts of whole texts; huge texts are encoded in overlapping chunks that are joined where both agree.

A chunk boundary is proven stable at a place p if the characters before and at p are ASCII of different kinds (white space
and marks, letters, digits), the latter a letter or digit, and both encodings hold the same tokens around p. Neither the
normaliser nor the pre-tokeniser of a file that this module knows (known_kind) looks across such a place, so tokens left of
it follow from the text before p alone and tokens right of it from the text after p. Where an overlap has no such place it
is widened, in the end to the whole text before it, and the next chunk is as long as all that is held: work stays in
proportion to the text, even if it is one word.
"""

from __future__ import annotations

import json
import re
import unicodedata
from array import array
from collections.abc import Iterable
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import claim_memory, load, no_cycle_search, sliced

CHUNK, OVERLAP, GUARD, BATCH_BYTES, LIMIT = 32_768, 512, 2, 4 << 20, 2048
#: White space as the pre-tokeniser of byte-level BPE knows it.
SPACE = "\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
#: Latin letters before white space or one of these marks are a chunk, so that a mark makes no other word of them. Only
#: letters count that the file's normaliser turns into letters alone (plain_letters).
LATIN, MARKS = [*range(0x41, 0x5B), *range(0x61, 0x7B), *range(0xC0, 0xD7), *range(0xD8, 0xF7), *range(0xF8, 0x2B0)], ".,!?;:|*$%&#"
CHUNKS = " ?[{latin}]+(?=[{space}{marks}]|\\Z)| ?[^{space}]+|[{space}]+(?![^{space}])|[{space}]+"
#: The pattern of words of the word-level file.
WORDS = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
WHITE = frozenset("\t\n\x0b\x0c\r \x85\xa0\u1680\u2028\u2029\u202f\u205f\u3000") | {chr(x) for x in range(0x2000, 0x200B)}
SCHEMA = "doc_id long, n_bytes long, n_tokens long, over_limit boolean"


@lru_cache(maxsize=4)
def tokenizer(name: str):
    import os

    from robust_spread import _tokenizer_assets
    from tokenizers import Tokenizer

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    found = Tokenizer.from_file(name if os.path.isabs(name) else _tokenizer_assets.path(name))
    found.no_truncation()
    found.no_padding()
    return found


def known_kind(tk) -> bool:
    """Whether the file's normaliser and pre-tokeniser are of the kinds for which cuts are proven: none, or composition, one
    space for white space and small letters, then byte-level words or WORDS."""
    parts = json.loads(tk.to_str())
    steps = parts["normalizer"]
    steps = steps["normalizers"] if steps and steps["type"] == "Sequence" else [steps] if steps else []
    plain = all(x["type"] in ("NFC", "Lowercase") or (x["type"], x.get("pattern"), x.get("content")) == ("Replace", {"Regex": r"\s+"}, " ") for x in steps)
    words = parts["pre_tokenizer"] or {}
    if words.get("type") == "Sequence" and len(words["pretokenizers"]) == 2:
        split, words = words["pretokenizers"]
        split = (split["type"], split.get("pattern"), split.get("behavior"), split.get("invert")) == ("Split", {"Regex": WORDS}, "Removed", True)
        fits = split and not words.get("use_regex")
    else:
        fits = bool(words.get("use_regex"))
    return plain and fits and words.get("type") == "ByteLevel" and not words.get("add_prefix_space") and parts["model"]["type"] == "BPE" and not parts["model"].get("dropout")


def plain_letters(tk) -> str:
    """Those of LATIN that the normaliser turns into letters alone; capital I with a dot, say, becomes a letter and a mark."""
    normal = tk.normalizer.normalize_str if tk.normalizer else str
    return "".join(c for c in map(chr, LATIN) if all(unicodedata.category(x)[0] == "L" for x in normal(c)))


class Encoder:
    """BPE with a bounded memory of the ids of chunks: no token, and nothing that a normaliser does, spans two of them.

    Chunks seen once are young and soon forgotten; those seen again are kept longer. Texts with special strings, and all
    texts of a file of another kind, are encoded as they are.
    """

    def __init__(self, name: str, most_young: int = 300_000, most_old: int = 500_000):
        self.tk, self.most_young, self.most_old, self.young, self.old = tokenizer(name), most_young, most_old, {}, {}
        self.known = known_kind(self.tk)
        self.chunks = re.compile(CHUNKS.format(latin=plain_letters(self.tk), space=SPACE, marks=MARKS)).findall
        self.special = [t.content for t in self.tk.get_added_tokens_decoder().values()]
        line = self.tk.encode("a\nb", add_special_tokens=False).ids
        self.line = line[1] if len(line) == 3 and self.tk.encode("\n", add_special_tokens=False).ids == line[1:2] else None

    def _new(self, chunks: list[str]) -> list[bytes]:
        """Ids of distinct chunks. Where a line feed is a token, many chunks are encoded as lines of one text."""
        if self.line is None:
            return [array("I", e.ids).tobytes() for e in self.tk.encode_batch_fast(chunks, add_special_tokens=False)]
        out: list[bytes] = []
        for low in range(0, len(chunks), 1000):
            some = chunks[low : low + 1000]
            ids = np.array(self.tk.encode_batch_fast(["\n".join(some)], add_special_tokens=False)[0].ids, "<u4")
            ends = np.append(np.flatnonzero(ids == self.line), len(ids))
            if len(ends) != len(some):
                raise AssertionError("a line feed merged with its neighbours")
            data, starts = ids.tobytes(), [0, *(4 * ends[:-1] + 4).tolist()]
            out += [data[a:b] for a, b in zip(starts, (4 * ends).tolist(), strict=True)]
        return out

    def _learn(self, missing: set[str]) -> None:
        if len(self.old) + len(missing) > self.most_old:
            self.old = {}
        if len(self.young) > self.most_young:
            self.young = {}
        again = missing.intersection(self.young)
        for c in again:
            self.old[c] = self.young.pop(c)
        new = list(missing.difference(again))
        blank = [c for c in new if c[-1] in WHITE]
        plain = list(set(new).difference(blank)) if blank else new
        self.young.update(zip(plain, self._new(plain), strict=True))
        for c in blank:
            self.old[c] = array("I", self.tk.encode(c, add_special_tokens=False).ids).tobytes()

    def __call__(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian 32-bit numbers."""
        with no_cycle_search():
            return self._ids(texts)

    def _ids(self, texts: list[str]) -> list[bytes]:
        whole = [not self.known or any(s in x for s in self.special) for x in texts]
        parts = [[] if w else self.chunks(x) for x, w in zip(texts, whole, strict=True)]
        flat = list(chain.from_iterable(parts))
        got = list(map(self.old.get, flat))
        missing = [i for i, x in enumerate(got) if x is None]
        if missing:
            names = [flat[i] for i in missing]
            self._learn(set(names))
            old, young = self.old, self.young
            for i, c in zip(missing, names, strict=True):
                x = old.get(c)
                got[i] = young[c] if x is None else x
        out, at = [], 0
        for x, w, p in zip(texts, whole, parts, strict=True):
            out.append(array("I", self.tk.encode(x, add_special_tokens=False).ids).tobytes() if w else b"".join(got[at : at + len(p)]))
            at += len(p)
        return out


@lru_cache(maxsize=4)
def encoder(name: str) -> Encoder:
    return Encoder(name)


def _placed(tk, text: str, low: int, high: int) -> tuple[list[int], list[int], list[int]]:
    e = tk.encode(text[low:high], add_special_tokens=False)
    offsets = e.offsets
    return e.ids, [low + a for a, _ in offsets], [low + b for _, b in offsets]


def _apart(before: str, here: str) -> bool:
    """Whether no word spans these neighbours: an apostrophe may begin one with letters, other marks and digits do not."""
    if not (before.isascii() and here.isascii() and here.isalnum()):
        return False
    return before in " \n\t" + MARKS or before.isdigit() and here.isalpha() or before.isalpha() and here.isdigit()


def _stable(text: str, left: tuple, right: tuple, low: int, high: int) -> tuple[int, int] | None:
    """Token numbers (in left, in right) of the first token at a stable place in [low, high), nearest to the middle."""
    (ids, starts, ends), (ids2, starts2, ends2) = left, right
    there = {at: k for k, at in reversed(list(enumerate(starts2))) if low < at < high}
    middle, best = (low + high) // 2, None
    for k in range(len(starts) - 1, GUARD - 1, -1):
        p = starts[k]
        if p <= low:
            break
        j = there.get(p)
        if j is None or j < GUARD or not _apart(text[p - 1], text[p]):
            continue
        if k + GUARD > len(ids) or j + GUARD > len(ids2):
            continue
        same = all(ids[k + d] == ids2[j + d] and starts[k + d] == starts2[j + d] and ends[k + d] == ends2[j + d] for d in range(-GUARD, GUARD))
        if same and ends[k - 1] <= p and (best is None or abs(p - middle) < best[0]):
            best = (abs(p - middle), k, j)
    return best and best[1:]


def encode_huge(tk, text: str, chunk: int = CHUNK, overlap: int = OVERLAP, known: bool | None = None) -> list[int]:
    """Ids of text, the same as those of one encoding of all of it. known tells what known_kind(tk) does, which reads the file."""
    if len(text) <= chunk or not (known_kind(tk) if known is None else known):
        return tk.encode(text, add_special_tokens=False).ids
    done: list[int] = []
    held, held_low, high = _placed(tk, text, 0, chunk), 0, chunk
    while high < len(text):
        wide = overlap
        while True:
            low, end = max(held_low, high - wide), min(len(text), high - wide + max(chunk, 2 * wide))
            if low == held_low:  # nothing agreed: encode both chunks as one, twice as long
                end = min(len(text), high + max(chunk, high - held_low))
                held, high = _placed(tk, text, held_low, end), end
                break
            after = _placed(tk, text, low, end)
            at = _stable(text, held, after, low, high)
            if at:
                done += held[0][: at[0]]
                held_low, held, high = after[1][at[1]], tuple(x[at[1] :] for x in after), end
                break
            wide *= 2
    return done + held[0]


def count_batches(batches: Iterable[pa.RecordBatch], name: str, chunk: int, overlap: int, limit: int) -> Iterable[pa.RecordBatch]:
    claim_memory("chunks", encoder.cache_clear)
    tk, encode = tokenizer(name), encoder(name)
    for batch in sliced(batches, "text", BATCH_BYTES):
        texts = [x or "" for x in batch.column("text").to_pylist()]
        n = [0] * len(texts)
        short = [i for i, x in enumerate(texts) if len(x) <= chunk]
        for i, ids in zip(short, encode([texts[i] for i in short]), strict=True):
            n[i] = len(ids) // 4
        for i, x in enumerate(texts):
            if len(x) > chunk:
                n[i] = len(encode_huge(tk, x, chunk, overlap, encode.known))
        sizes = [len(x.encode()) for x in texts]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), pa.array(sizes, pa.int64()), pa.array(n, pa.int64()), pa.array([x > limit for x in n])], ["doc_id", "n_bytes", "n_tokens", "over_limit"])


def count_tokens(docs: DataFrame, name: str = "word_bpe_49k.json", chunk: int = CHUNK, overlap: int = OVERLAP, limit: int = LIMIT) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit of each row of docs (doc_id, text).

    Null text counts as empty with no tokens; a null doc_id and repeated rows are passed on; other columns are ignored.
    """
    return docs.select("doc_id", "text").mapInArrow(lambda batches: count_batches(batches, name, chunk, overlap, limit), SCHEMA)


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """count_tokens() on all documents, with their whole texts, for the word-level file."""
    return count_tokens(load(spark, sf_dir, "documents"))
