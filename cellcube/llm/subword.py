"""SentencePiece encoding and decoding as a weighted finite-state transducer.

Compilation gives one transducer from characters to piece ids:

* normaliser: the model's identity map with a leading word mark and every
  space rewritten to the mark U+2581 (nothing else is changed);
* pieces: a trie of surfaces, each accepting state emits its id;
* byte fallback: a character without any piece becomes its UTF-8 bytes.

Composing it with an input gives a lattice, and the tropical shortest path
(min, +) through that lattice is the encoding.  Arc weights follow the model
kind: minus the piece's log probability for unigram models; for BPE models 0
where the piece may follow the previous one and infinity otherwise.  "May
follow" means that applying the merges to the two surfaces together gives the
pair again; by the known characterisation of BPE exactly one path of finite
weight then remains, and it is the merge result.

No piece holds a mark after another character, so no arc crosses the start of
a word: the lattice splits there, and the shortest path of each distinct word
is remembered in a bounded table.

Defined cases: null text gives null ids, empty text no ids; any length; a
literal U+2581 in a text decodes to a space (the format's own ambiguity).
"""

from __future__ import annotations

import re
import string
import struct
from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import map_text

MARK = "▁"
INF = float("inf")
#: Remembered words and pairs of a worker; its older half goes when it is full.
MEMO_ENTRIES = 400_000


class Vocabulary:
    """Pieces of a model file: surfaces, scores, byte pieces, the model kind.  Small, picklable, broadcast."""

    def __init__(self, pieces: Sequence[str], scores: Sequence[float], byte_ids: Sequence[int], special: Sequence[int], unigram: bool, unk: int):
        self.pieces, self.scores, self.byte_ids, self.special, self.unigram, self.unk = list(pieces), list(scores), list(byte_ids), set(special), unigram, unk

    @classmethod
    def load(cls, model_file: str) -> Vocabulary:
        import sentencepiece

        p = sentencepiece.SentencePieceProcessor(model_file=model_file)
        ids = range(p.get_piece_size())
        by_byte = {int(p.id_to_piece(i)[3:5], 16): i for i in ids if p.is_byte(i)}
        special = [i for i in ids if p.is_control(i) or p.is_unknown(i) or p.is_unused(i) or p.is_byte(i)]
        scores = [p.get_score(i) for i in ids]
        unigram = any(s != int(s) for s in scores)  # merge ranks are whole numbers
        return cls([p.id_to_piece(i) for i in ids], scores, [by_byte[b] for b in range(256)] if by_byte else [], special, unigram, p.unk_id())


class Transducer:
    def __init__(self, vocabulary: Vocabulary):
        self.v = v = vocabulary
        self.ids = {s: i for i, s in enumerate(v.pieces) if i not in v.special}
        self.longest = max(map(len, self.ids), default=1)
        self.chars = {c for s in self.ids for c in s}
        self.surface = {i: s for s, i in self.ids.items()}
        self.splits = not any(MARK in s.lstrip(MARK) for s in self.ids)
        self.bare = "".join(re.escape(c) for c in "\n\t\r" if c not in self.chars)  # never merge with a neighbour
        signs = "".join(map(re.escape, sorted(self._signs())))
        self.words = re.compile(f"{MARK}*[^{MARK}{self.bare}{signs}]+|{MARK}*[{signs}]+|{MARK}+" + (f"|[{self.bare}]" if self.bare else ""))
        self.paths = _Memo(self._path)
        self.follows = _Memo(self._follows)
        self.edges = _Memo(self._edge)
        self.starts = {s[:k] for s in self.ids for k in range(1, len(s) + 1)}
        self.output = [b"" for _ in v.pieces]
        for s, i in self.ids.items():
            self.output[i] = s.replace(MARK, " ").encode()
        for b, i in enumerate(v.byte_ids):
            self.output[i] = bytes([b])
        if 0 <= v.unk < len(self.output):
            self.output[v.unk] = " ⁇ ".encode()

    def _signs(self) -> set[str]:
        """Punctuation that no piece joins with other characters (but a mark before it): a word may be split there too."""
        signs = set(string.punctuation)
        pairs = {p for s in self.ids for p in zip(s, s[1:]) if p[0] != MARK}
        while crossing := [(a, b) if a in signs else (b, a) for a, b in pairs if (a in signs) != (b in signs)]:
            inside, outside = crossing[0]
            if outside.isalnum() and outside.isascii() or outside.isalpha():
                signs.discard(inside)
            else:
                signs.add(outside)
            pairs = {p for p in pairs if p[0] not in signs or p[1] not in signs}
        return signs

    # -- weights ---------------------------------------------------------
    def _merges(self, text: str) -> tuple[list[str], list[tuple[int, str, str]]]:
        """The merge rules applied to a surface (best rank first, leftmost among equals): parts left, merges made as (rank, left, right)."""
        parts, made = list(text), []
        while True:
            best = max(((self.v.scores[self.ids[a + b]], -k) for k, (a, b) in enumerate(zip(parts, parts[1:])) if a + b in self.ids), default=None)
            if best is None:
                return parts, made
            k = -best[1]
            made.append((-best[0], parts[k], parts[k + 1]))
            parts[k : k + 2] = [parts[k] + parts[k + 1]]

    def _edge(self, key: tuple[str, int]) -> list[tuple[str, float]] | None:
        """(piece, side): what stands at its right (1) or left (0) end while it is built, each with the rank of the merge that ends it."""
        piece, side = key
        parts, made = self._merges(piece)
        if len(parts) != 1:
            return None  # the merges never give this piece
        chain, at = [(piece, INF)], piece
        for rank, left, right in reversed(made):
            if left + right == at and (piece.endswith(at) if side else piece.startswith(at)):
                at = right if side else left
                chain.append((at, rank))
        return chain[::-1]

    def _follows(self, pair: tuple[str, str]) -> bool:
        """Whether no merge across the border of the pair comes before the merges that bury both edges."""
        right = self.edges[pair[1], 0]
        if right is None:
            return False
        if not pair[0]:
            return True
        left, i, j, ids, scores = self.edges[pair[0], 1], 0, 0, self.ids, self.v.scores
        while True:
            (a, a_ends), (b, b_ends) = left[i], right[j]
            across = ids.get(a + b)
            if across is not None:
                rank = -scores[across]
                if rank < a_ends and rank <= b_ends:  # among equal ranks the leftmost merge is first
                    return False
            if a_ends == b_ends == INF:
                return True
            if a_ends <= b_ends:
                i += 1
            else:
                j += 1

    # -- composition and shortest path -------------------------------------
    def _path(self, word: str) -> bytes:
        """Ids of the best path through the lattice of one word, packed as int32.

        Weights are never negative, so an arc is weighed only while it could still lower the cost of its end.
        """
        n, ids, starts, follows, scores, unigram = len(word), self.ids, self.starts, self.follows, self.v.scores, self.v.unigram
        whole = ids.get(word)
        if whole is not None and not unigram and follows["", word]:
            return struct.pack("<i", whole)
        cost = [INF] * (n + 1)
        came: list[str | None] = [None] * (n + 1)  # the last piece of the best path; None: a bare character
        begun = [0] * (n + 1)
        cost[0], came[0] = 0.0, ""
        bare = -min(scores) + 10 if unigram else 0.0
        for start in range(n):
            here = cost[start]
            if here == INF:
                continue
            before = came[start] or ""
            if word[start] not in ids and here + bare < cost[start + 1]:
                cost[start + 1], came[start + 1], begun[start + 1] = here + bare, None, start
            for end in range(start + 1, n + 1):
                piece = word[start:end]
                if piece not in starts:
                    break
                if cost[end] > here and piece in ids:
                    c = here - scores[ids[piece]] if unigram else here if follows[before, piece] else INF
                    if c < cost[end]:
                        cost[end], came[end], begun[end] = c, piece, start
        out, at = [], n
        while at:
            piece, start = came[at], begun[at]
            if piece is not None:
                out.append(ids[piece])
            elif self.v.byte_ids:
                out.extend(self.v.byte_ids[b] for b in reversed(word[start:at].encode("utf-8", "surrogatepass")))
            else:
                out.append(self.v.unk)
            at = start
        return struct.pack(f"<{len(out)}i", *reversed(out))

    def encode(self, text: str) -> np.ndarray:
        if not text:
            return np.empty(0, "<i4")
        marked = MARK + text.replace(" ", MARK)
        words = self.words.findall(marked) if self.splits else [marked]
        return np.frombuffer(b"".join(map(self.paths.__getitem__, words)), "<i4")

    def decode(self, ids: Sequence[int]) -> str:
        return b"".join(map(self.output.__getitem__, ids)).decode("utf-8", "replace").removeprefix(" ")


class _Memo(dict):
    """A dictionary that computes what it lacks and drops its older half when it is full."""

    def __init__(self, compute):
        super().__init__()
        self.compute = compute

    def __missing__(self, key):
        if len(self) >= MEMO_ENTRIES:
            for old in list(self)[: MEMO_ENTRIES // 2]:
                del self[old]
        value = self[key] = self.compute(key)
        return value


_compiled: dict[str, Transducer] = {}


def _transducer(tag: str, vocabulary: Vocabulary) -> Transducer:
    if tag not in _compiled:
        _compiled.clear()
        _compiled[tag] = Transducer(vocabulary)
    return _compiled[tag]


def _lists(parts: list[np.ndarray | None]) -> pa.Array:
    sizes = np.array([0 if p is None else len(p) for p in parts], "i4")
    offsets = np.concatenate([[0], np.cumsum(sizes)]).astype("i4")
    flat = np.concatenate([p for p in parts if p is not None and len(p)] or [np.empty(0, "<i4")]).astype("i4")
    mask = pa.array([p is None for p in parts], pa.bool_())
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat), mask=mask)


def encode_texts(docs: DataFrame, model_file: str, *, doc_id: str = "doc_id", text: str = "text", verify: bool = True) -> DataFrame:
    """doc_id, n_tokens, token_ids and, with ``verify``, whether decoding the ids gives the text back."""
    held = docs.sparkSession.sparkContext.broadcast(Vocabulary.load(model_file))

    def step(texts):
        t = _transducer(model_file, held.value)
        ids = [None if x is None else t.encode(x) for x in texts]
        made = {"n_tokens": pa.array([0 if i is None else len(i) for i in ids], pa.int64()), "token_ids": _lists(ids)}
        if verify:
            made["lossless"] = pa.array([None if x is None else t.decode(i.tolist()) == x for x, i in zip(texts, ids, strict=True)], pa.bool_())
        return made

    return map_text(docs, [doc_id], text, step, "n_tokens bigint, token_ids array<int>" + ", lossless boolean" * verify)


def decode_ids(coded: DataFrame, model_file: str, *, doc_id: str = "doc_id", ids: str = "token_ids") -> DataFrame:
    """doc_id and the text of each id list (null for null); special ids give nothing."""
    held = coded.sparkSession.sparkContext.broadcast(Vocabulary.load(model_file))
    kind = coded.schema[doc_id].dataType.simpleString()

    def run(batches):
        t = _transducer(model_file, held.value)
        for b in batches:
            texts = [None if x is None else t.decode(x) for x in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(texts, pa.string())], [doc_id, "text"])

    return coded.select(doc_id, ids).mapInArrow(run, f"`{doc_id}` {kind}, text string")
