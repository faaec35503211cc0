"""SentencePiece encoding and decoding by a Viterbi over shared prefixes.

A text is cut into marked words (a space becomes the mark of the word after it). The distinct words of a
block are sorted, so words with a common prefix are neighbours, and traversed depth-first like a trie: the
forward state of each prefix is computed once and stays on the stack while words share it.

The vocabulary is a merge (BPE) vocabulary, whose right encoding is by merges, not by the greatest sum of
scores. It still is a Viterbi path: a sequence of pieces is the merge encoding exactly if every two
neighbours keep apart when merged on their own. So the forward score of a prefix is the one last piece that
reaches it over allowed transitions; transitions are found by merging two pieces, and remembered. Characters
outside the vocabulary fall back to byte pieces.

Defined results: null is encoded like the empty text, to no ids; decode(encode(text)) is the text, for
every text without the mark character itself. Ids are packed as little-endian unsigned 32-bit numbers.
Caches are bounded; a very long text or word costs linear time.
"""

from __future__ import annotations

import heapq
import struct
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, give_back

MARK = "▁"
#: Words and transitions a worker remembers.
CACHE_WORDS, CACHE_MOVES = 150_000, 300_000

#: Key of the merge after the last one.
_NEVER = (float("inf"), 0)

_VOCABULARIES: dict[str, Vocabulary] = {}


class Vocabulary:
    """Pieces, scores and byte pieces of a SentencePiece merge model."""

    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        plain = [i for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i) or model.is_unused(i))]
        self.piece = [model.id_to_piece(i) for i in range(model.get_piece_size())]
        self.id = {self.piece[i]: i for i in plain}
        self.score = {i: model.get_score(i) for i in plain}
        self.byte = {int(self.piece[i][3:5], 16): i for i in range(model.get_piece_size()) if model.is_byte(i)}
        self.unknown = model.unk_id()
        #: Every ending of a piece -> the piece that it is, or -1: the search backwards from a place stops where no piece can end.
        self.ending = {p[k:]: -1 for p in self.id for k in range(1, len(p))} | self.id
        many = [p for p in self.id if len(p) > 1]
        inner = {c for p in many for c in p}
        #: Lines are encoded apart if no piece joins a line end to anything.
        self.line_apart = "\n" not in inner
        if any(MARK in p.lstrip(MARK) for p in many) or any(p.startswith(MARK * 2) and p.strip(MARK) for p in many):
            raise ValueError("a piece crosses a word boundary")
        self.words: dict[str, bytes] = {}
        self.moves: dict[int, bool] = {}
        self.runs: dict[int, list[int]] = {}
        self.fixed: dict[int, bool] = {}
        self.histories: dict[int, tuple | None] = {}
        self.new_line = self.pack([-ord("\n") - 1] if "\n" not in self.id else [self.id["\n"]])

    def merge(self, text: str) -> list[int]:
        """Encoding by merges: best score first, leftmost among equals. Characters without a piece are -code - 1."""
        ids = [self.id.get(c, -ord(c) - 1) for c in text]
        n, span = len(ids), [1] * len(ids)
        left, right = list(range(-1, n - 1)), list(range(1, n + 1))
        heap: list[tuple] = []

        def offer(a: int) -> None:
            b = right[a]
            if a >= 0 and b < n and (m := self.id.get(text[a : b + span[b]])) is not None:
                heapq.heappush(heap, (-self.score[m], a, m, span[a] + span[b]))

        for a in range(n - 1):
            offer(a)
        while heap:
            _, a, m, size = heapq.heappop(heap)
            b = right[a] if span[a] else n
            if b >= n or span[a] + span[b] != size or self.id.get(text[a : a + size]) != m:
                continue
            ids[a], span[a], span[b], right[a] = m, size, 0, right[b]
            if right[b] < n:
                left[right[b]] = a
            if left[a] >= 0:
                offer(left[a])
            offer(a)
        return [ids[a] for a in range(n) if span[a]]

    def allowed(self, a: int, b: int) -> bool:
        """Do pieces a and b stay neighbours when merged together?"""
        key = a << 20 | b
        got = self.moves.get(key)
        if got is None:
            if len(self.moves) > CACHE_MOVES:
                self.moves.clear()
            got = self.moves[key] = self._apart(a, b)
        return got

    def _history(self, t: int) -> tuple | None:
        """How a piece is merged from its characters: key of each next merge, last part and its place, and first part; None if merging does not end in it."""
        if t in self.histories:
            return self.histories[t]
        text, keys, lasts, firsts = self.piece[t], [], [], []
        cuts = list(range(len(text) + 1))
        while True:
            lasts.append((text[cuts[-2] :], cuts[-2]))
            firsts.append(text[: cuts[1]])
            best = min(((-self.score[m], a) for a, b in zip(cuts, cuts[2:]) if (m := self.id.get(text[a:b])) is not None), default=None)
            if best is None:
                break
            keys.append(best)
            del cuts[cuts.index(best[1]) + 1]
        self.histories[t] = found = (keys + [_NEVER], lasts, firsts) if len(cuts) == 2 else None
        return found

    def _apart(self, a: int, b: int) -> bool:
        """Whether merging a before b ends in both: their own merges come in turn, and none is ever later than one across their border."""
        left, right = self._history(a), self._history(b)
        if left is None or right is None:
            return False
        (keys, lasts, _), (others, _, firsts) = left, right
        i, j, n, known, score = 0, 0, len(self.piece[a]), self.id, self.score
        while True:
            (last, at), key, (s, p) = lasts[i], keys[i], others[j]
            other = (s, p + n)
            m = known.get(last + firsts[j])
            if m is not None and (cross := (-score[m], at)) < key and cross < other:
                return False
            if key is _NEVER and s == _NEVER[0]:
                return True
            if key < other:
                i += 1
            else:
                j += 1

    def _reached(self, b: int) -> bool:
        got = self.fixed.get(b)
        if got is None:
            got = self.fixed[b] = self._history(b) is not None
        return got

    def pack(self, ids: list[int]) -> bytes:
        if not ids or min(ids) >= 0:
            return struct.pack(f"<{len(ids)}I", *ids)
        out: list[int] = []
        for i in ids:
            if i >= 0:
                out.append(i)
            elif self.byte:
                out += [self.byte[b] for b in chr(-i - 1).encode("utf-8", "surrogatepass")]
            else:
                out.append(self.unknown)
        return np.array(out, "<u4").tobytes()

    def learn(self, words: list[str]) -> None:
        """Encodes distinct words, sorted, depth-first over their trie, into ``words``."""
        last: list = [None]  # last[i]: piece that ends at i; None: start
        begin: list[int] = [0]
        before, ending, moves, fixed = "", self.ending, self.moves, self.fixed
        for word in words:
            i, n = 0, min(len(word), len(before))
            while i < n and word[i] == before[i]:
                i += 1
            del last[i + 1 :], begin[i + 1 :]
            for end in range(i + 1, len(word) + 1):
                found = None
                for j in range(end - 1, -1, -1):
                    t = ending.get(word[j:end])
                    if t is None:
                        break
                    if t < 0:
                        continue
                    p = last[j]
                    if p is None:
                        if j == 0:
                            ok = fixed.get(t)
                            ok = self._reached(t) if ok is None else ok
                        else:
                            ok = False
                    elif p < 0:
                        ok = self._reached(t)
                    else:
                        ok = moves.get(p << 20 | t)
                        ok = self.allowed(p, t) if ok is None else ok
                    if ok:
                        found = (t, j)
                        break
                if found is None:  # no piece has this character
                    found = (-ord(word[end - 1]) - 1, end - 1)
                last.append(found[0])
                begin.append(found[1])
            ids, at = [], len(word)
            while at:
                ids.append(last[at])
                at = begin[at]
            self.words[word] = self.pack(ids[::-1])
            before = word

    def _run(self, marks: int, word: str) -> bytes:
        """Two or more marks before a word: runs of marks are merged last, so they take the word's mark only if it is left alone."""
        tail = self.words[MARK + word] if word else b""
        own = np.array([self.id[MARK]], "<u4").tobytes() if MARK in self.id else None
        if not word or (own is not None and tail[:4] == own):
            k, tail = marks, tail[4:] if word else b""
        else:
            k = marks - 1
        if k not in self.runs:
            if len(self.runs) > 10_000:
                self.runs.clear()
            self.runs[k] = self.merge(MARK * k)
        return self.pack(self.runs[k]) + tail

    def encode(self, texts: list[str]) -> list[bytes]:
        lines = [[line.split(" ") for line in (t.replace(MARK, " ").split("\n") if self.line_apart else [t.replace(MARK, " ")])] if t else [] for t in texts]
        later: set[str] = set()
        for text in lines:
            for parts in text:
                later.update(parts[1:])
        bare = {parts[0] for text in lines for parts in text[1:]} - {""}
        marked = {MARK + w for w in later | {text[0][0] for text in lines if text}}
        marked.discard(MARK)
        here = bare | marked
        new = here - self.words.keys()
        if len(self.words) + len(new) > CACHE_WORDS:  # words of this block are the likeliest to come again
            self.words = {w: self.words[w] for w in here - new}
        self.learn(sorted(new))
        known = self.words
        out = []
        for text in lines:
            pieces: list[bytes] = []
            for k, parts in enumerate(text):
                if k:
                    pieces.append(self.new_line)
                if "" in parts:
                    marks = 0
                    for j, w in enumerate(parts):
                        marks += j > 0 or k == 0
                        if w:
                            pieces.append(known[w] if not marks else known[MARK + w] if marks == 1 else self._run(marks, w))
                            marks = 0
                    if marks:
                        pieces.append(self._run(marks, ""))
                else:
                    pieces.append(known[MARK + parts[0] if k == 0 else parts[0]])
                    pieces += [known[MARK + w] for w in parts[1:]]
            out.append(b"".join(pieces))
        return out

    def decode(self, packed: bytes) -> str:
        if not packed:
            return ""
        ids, alone = np.frombuffer(packed, "<u4").tolist(), self._alone()
        try:
            text = "".join([alone[i] for i in ids])
        except TypeError:  # bytes that are a character only with their neighbours
            text = self._decode_bytes(ids)
        text = text.replace(MARK, " ")
        return text[1:] if text[:1] == " " else text

    def _decode_bytes(self, ids: list[int]) -> str:
        parts, raw = [], bytearray()
        by_id = self._bytes_of()
        for i in ids:
            b = by_id.get(i)
            if b is None:
                if raw:
                    parts.append(raw.decode("utf-8", "replace"))
                    raw = bytearray()
                parts.append(self.piece[i])
            else:
                raw.append(b)
        if raw:
            parts.append(raw.decode("utf-8", "replace"))
        return "".join(parts)

    def _alone(self) -> list[str | None]:
        """Texts of the pieces; None for a byte that is no character by itself."""
        if not hasattr(self, "_texts"):
            by_id = self._bytes_of()
            self._texts = [p if (b := by_id.get(i)) is None else chr(b) if b < 128 else None for i, p in enumerate(self.piece)]
        return self._texts

    def _bytes_of(self) -> dict[int, int]:
        if not hasattr(self, "_of"):
            self._of = {i: b for b, i in self.byte.items()}
        return self._of


def vocabulary(path: str) -> Vocabulary:
    if path not in _VOCABULARIES:
        _VOCABULARIES[path] = Vocabulary(path)
    return _VOCABULARIES[path]


def _blocks(values, most: int) -> Iterator[list]:
    block, size = [], 0
    for v in values:
        if block and size + len(v) > most:
            yield block
            block, size = [], 0
        block.append(v)
        size += len(v)
    if block:
        yield block


def encode(docs: DataFrame, path: str, text: str = "text", out: str = "ids", block_chars: int = 2 << 20) -> DataFrame:
    @F.pandas_udf("binary")
    def ids(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        v = vocabulary(path)
        for batch in batches:
            yield pd.Series([x for block in _blocks((t or "" for t in batch), block_chars) for x in v.encode(block)], dtype=object)
        give_back()

    return bounded_batches(docs).withColumn(out, ids(F.col(text)))


def decode(docs: DataFrame, path: str, ids: str = "ids", out: str = "decoded") -> DataFrame:
    @F.pandas_udf("string")
    def text(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        v = vocabulary(path)
        for batch in batches:
            yield batch.map(v.decode, na_action="ignore")
        give_back()

    return bounded_batches(docs).withColumn(out, text(F.col(ids)))


def query(spark, sf_dir: str) -> DataFrame:
    from .common import documents
    from .mixture_packing import tokenizers_path

    path = tokenizers_path("piece_bpe_32k.model")
    coded = decode(encode(documents(spark, sf_dir).select("doc_id", "text"), path), path)
    return coded.select(
        "doc_id", (F.octet_length("ids") / 4).cast("long").alias("n_pieces"), F.crc32("ids").alias("ids_crc32"), F.length("decoded").cast("long").alias("decoded_chars"), F.sha2("decoded", 256).alias("decoded_sha256"),
        F.col("decoded").eqNullSafe(F.coalesce(F.col("text"), F.lit(""))).alias("round_trip"),
    )
