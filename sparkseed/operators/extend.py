"""Seed extension: best local alignment of candidate pairs, with affine gaps.

A pair is searched in bands round the diagonals that hold a seed hit. The best stretch without gaps on those diagonals
has a score; an alignment that beats it can pay for so many gap symbols and no more, so no cell further from a seeded diagonal
can be on a better alignment that touches one. With few edits a band is a few cells wide, so gaps cost little more
than none. ``whole`` makes every diagonal of the pair part of the band: the full matrix.

Rows of the band run over all pairs of a batch at once: a row needs the row above (gaps in the target) and a running maximum along
itself (gaps in the query), both vector operations. A cell holds its score and, in its low bits, where its alignment began. Ties: highest score, then
smallest end in the target, smallest end in the query, latest start in the target, latest start in the query.
An alignment without gaps is preferred to one with gaps of the same score.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Scoring:
    """Scores of equal and unequal symbols, and the cost of a gap: gap_open for its first symbol, gap_extend for each more.

    ``matrix`` maps pairs of symbols to scores, for alphabets with graded similarity; pairs it lacks use match
    or mismatch.
    """

    match: int = 2
    mismatch: int = -2
    gap_open: int = 3
    gap_extend: int = 1
    matrix: dict[tuple[str, str], int] | None = field(default=None, hash=False)

    def __post_init__(self):
        if self.match <= 0 or self.mismatch >= 0 or self.gap_open < self.gap_extend or self.gap_extend < 0:
            raise ValueError("scoring needs match > 0 > mismatch and gap_open >= gap_extend >= 0")

    def linear(self) -> Scoring:
        """Every symbol of a gap costs what the first one does."""
        return replace(self, gap_extend=self.gap_open)

    @property
    def most(self) -> int:
        """Greatest score of a symbol."""
        return max([self.match, *(self.matrix or {}).values()])

    def gaps_above(self, n, score):
        """Gap symbols that an alignment of ``n`` query symbols can have and still score more than ``score``; numbers or columns."""
        spare = n * self.most - self.gap_open - score
        step = max(self.gap_extend, 1)
        if isinstance(spare, Column):
            return F.greatest(F.ceil(spare / step), F.lit(0)).cast("int") if self.gap_extend else F.lit(1 << 30)
        return max(-(-spare // step), 0) if self.gap_extend else 1 << 30

    def gains(self, q: np.ndarray, t: np.ndarray) -> np.ndarray:
        """Score of code points ``q`` against ``t``."""
        out = np.where(q == t, self.match, self.mismatch).astype(np.int64)
        for (a, b), v in (self.matrix or {}).items():
            out[(q == ord(a)) & (t == ord(b))] = v
        return out


def _points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int32)


@dataclass
class Found:
    """One alignment, coordinates from 0, ends exclusive; ``cigar`` has = equal, X unequal, I only in the query, D only in the target."""

    score: int = 0
    q_start: int = 0
    q_end: int = 0
    t_start: int = 0
    t_end: int = 0
    cigar: str = ""

    def beats(self, other: Found) -> bool:
        return (-self.score, self.t_end, self.q_end) < (-other.score, other.t_end, other.q_end)


def _runs(ops: str) -> str:
    out, last, n = [], "", 0
    for o in ops:
        if o == last:
            n += 1
        else:
            if n:
                out.append(f"{n}{last}")
            last, n = o, 1
    return "".join([*out, f"{n}{last}"]) if n else ""


def _compared(q: str, t: str) -> str:
    return _runs("".join("=" if a == b else "X" for a, b in zip(q, t)))


def ungapped_batch(queries: list[str], targets: list[str], s: Scoring, block: int = 1 << 14) -> np.ndarray:
    """(score, start, end) of the best stretch of each pair aligned symbol by symbol: first end, latest start; all 0 where nothing scores."""
    out = np.zeros((len(queries), 3), np.int64)
    for lo in range(0, len(queries), block):
        q, t = queries[lo : lo + block], targets[lo : lo + block]
        width = max(map(len, q), default=0)
        if not width:
            continue
        sides = [np.frombuffer("".join(x.ljust(width, "\0")[:width] for x in v).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(len(q), width).astype(np.int32) for v in (q, t)]
        gains = s.gains(*sides)
        gains[np.arange(width) >= np.array([len(x) for x in q])[:, None]] = s.mismatch
        total = np.concatenate((np.zeros((len(q), 1), np.int64), np.cumsum(gains, axis=1)), axis=1)
        lowest = np.minimum.accumulate(total, axis=1)
        rise = total[:, 1:] - lowest[:, :-1]
        end = rise.argmax(1)
        row = np.arange(len(q))
        score = np.maximum(rise[row, end], 0)
        begin = np.maximum.accumulate(np.where(total == lowest, np.arange(width + 1), 0), axis=1)[row, end]
        out[lo : lo + block] = np.where(score[:, None] > 0, np.stack([score, begin, end + 1], 1), 0)
    return out


#: Cells of one row of a batch of bands, and of its whole traceback.
CELLS, TRACE = 1 << 18, 1 << 25
_LOW = -(1 << 60)


def band_batch(queries: list[np.ndarray], targets: list[np.ndarray], first: list[int], width: list[int], s: Scoring, cigar: bool = False) -> list[Found]:
    """Best alignment of each query with its target on ``width`` diagonals from ``first`` (target place less query place)."""
    n = len(queries)
    size = np.array([len(q) for q in queries])
    h, w = int(size.max(initial=0)), max(width, default=0)
    if not n or not h or not w:
        return [Found() for _ in range(n)]
    q = np.full((n, h), -1, np.int32)
    t = np.full((n, h + w - 1), -2, np.int32)
    for i in range(n):
        q[i, : size[i]] = queries[i]
        lo = max(first[i], 0)
        part = targets[i][lo : max(lo, first[i] + width[i] + len(queries[i]) - 1)]
        t[i, lo - first[i] : lo - first[i] + len(part)] = part
    q_bits = h.bit_length()
    shift = q_bits + (h + w).bit_length()
    if (h * s.most).bit_length() + shift > 59:
        raise ValueError("query and target are too long to be aligned in one piece")
    one = 1 << shift
    opened, longer = s.gap_open * one, s.gap_extend * one
    column = np.arange(w, dtype=np.int64)
    outside = column >= np.array(width)[:, None]
    steps = longer * column
    above = np.full((n, w + 1), _LOW, np.int64)
    down = np.full((n, w + 1), _LOW, np.int64)
    left = np.full((n, w), _LOW, np.int64)
    best, best_t, best_q = np.zeros(n, np.int64), np.full(n, 1 << 40, np.int64), np.zeros(n, np.int64)
    trace = np.zeros((h, n, w), np.uint8) if cigar else None
    row_of = np.arange(n)
    for i in range(h):
        qi, ti = q[:, i : i + 1], t[:, i : i + w]
        gain = s.gains(qi, ti) * one
        gain[(ti < 0) | (qi < 0)] = _LOW
        across = np.maximum(above[:, :w], ((column + i) << q_bits) | i) + gain
        further = down[:, 1:] - longer
        fresh = above[:, 1:] - opened
        down[:, :w] = np.maximum(further, fresh)
        row = np.maximum(across, down[:, :w])
        lead = np.maximum.accumulate(row + steps, axis=1)
        left[:, 1:] = lead[:, :-1] - opened - (steps[1:] - longer)
        full = np.maximum(row, left)
        full[outside] = _LOW
        np.maximum(full, _LOW, out=full)
        if cigar:
            move = np.where(full == across, 0, np.where(full == left, 1, 2)).astype(np.uint8)
            # 4: the gap in the query was opened here; 8: the gap in the target was.
            begun = np.zeros((n, w), bool)
            begun[:, 1:] = left[:, 1:] == row[:, :-1] - opened
            trace[i] = move | (begun.astype(np.uint8) << 2) | ((down[:, :w] == fresh).astype(np.uint8) << 3)
        score = full >> shift
        at = score.argmax(1)
        top = score[row_of, at]
        end = at + i + 1
        better = (top > 0) & ((top > best >> shift) | ((top == best >> shift) & (end < best_t)))
        best = np.where(better, full[row_of, at], best)
        best_t, best_q = np.where(better, end, best_t), np.where(better, i + 1, best_q)
        above[:, :w] = full
    out = []
    start_q, start_t = best & ((1 << q_bits) - 1), (best & (one - 1)) >> q_bits
    base = np.array(first)
    ops = _traced(trace, best_q, best_t, start_q, start_t, q, t) if cigar else [""] * n
    for i in range(n):
        hit = int(best[i] >> shift) if best[i] > 0 else 0
        out.append(Found(hit, int(start_q[i]), int(best_q[i]), int(base[i] + start_t[i]), int(base[i] + best_t[i]), ops[i]) if hit else Found())
    return out


def _traced(trace: np.ndarray, best_q, best_t, start_q, start_t, q: np.ndarray, t: np.ndarray) -> list[str]:
    """Cigars of all pairs, walked back together. Places in the target count from the first diagonal."""
    n = len(best_q)
    i, j = best_q - 1, np.where(best_q > 0, best_t - 1, 0)  # last symbols
    state = np.zeros(n, np.int64)
    live = np.flatnonzero(best_q > 0)
    steps: list[tuple[np.ndarray, np.ndarray]] = []
    while len(live):
        a, b, st = i[live], j[live], state[live]
        flag = trace[a, live, b - a]
        st = np.where(st == 0, flag & 3, st)
        sign = np.where(st == 0, np.where(q[live, a] == t[live, b], ord("="), ord("X")), np.where(st == 1, ord("D"), ord("I")))
        steps.append((live, sign))
        ended = (st == 0) & (a == start_q[live]) & (b == start_t[live])
        state[live] = np.where(st == 1, np.where(flag & 4, 0, 1), np.where(st == 2, np.where(flag & 8, 0, 2), 0))
        i[live] = np.where(st == 1, a, a - 1)
        j[live] = np.where(st == 2, b, b - 1)
        live = live[~ended]
    signs: list[list[str]] = [[] for _ in range(n)]
    for who, sign in steps:
        for k, c in zip(who.tolist(), sign.tolist()):
            signs[k].append(chr(c))
    return [_runs("".join(reversed(x))) for x in signs]


def _grouped(items: list[tuple[int, int]], cigar: bool) -> Iterator[list[int]]:
    """Numbers of ``items`` (query symbols, diagonals) of like size that share a batch."""
    order = sorted(range(len(items)), key=lambda i: (items[i][1], items[i][0]))
    lo = 0
    while lo < len(order):
        hi, tall = lo + 1, items[order[lo]][0]
        while hi < len(order):
            tall = max(tall, items[order[hi]][0])
            cells = (hi - lo + 1) * items[order[hi]][1]
            if cells > CELLS or (cigar and cells * tall > TRACE):
                break
            hi += 1
        yield order[lo:hi]
        lo = hi


def align_pairs(pairs: list[tuple[str, int, list[int], Callable[[int, int], str]]], s: Scoring, cigar: bool = False, gaps: bool = True, least: int = 1) -> tuple[list[Found], list[list[int]]]:
    """Best alignment of each pair (query, symbols of the target, seeded diagonals, stretch of the target between two places), and its true diagonals.

    A diagonal whose best stretch scores less than ``least`` holds no true seed and is left out; without any the result is empty.
    """
    qs, ts, of, diag = [], [], [], []
    for k, (q, size, diags, text) in enumerate(pairs):
        for d in diags:
            a, b = max(0, -d), min(len(q), size - d)
            if b > a:
                qs.append(q[a:b])
                ts.append(text(a + d, b + d))
                of.append(k)
                diag.append(d)
    best = [Found() for _ in pairs]
    seeded: list[list[int]] = [[] for _ in pairs]
    for k, d, (score, a, b) in zip(of, diag, ungapped_batch(qs, ts, s).tolist()):
        if score >= least:
            seeded[k].append(d)
            skip = max(0, -d)
            found = Found(score, a + skip, b + skip, a + skip + d, b + skip + d)
            if not best[k].score or found.beats(best[k]):
                best[k] = found
    gapped = set()
    if gaps:
        bands: list[tuple[int, int, int]] = []  # pair, first diagonal, diagonals
        for k, (q, size, _, _) in enumerate(pairs):
            g = s.gaps_above(len(q), best[k].score)
            if not g or not seeded[k]:
                continue
            lowest, highest = 1 - len(q), size - 1
            ends: list[list[int]] = []
            for d in sorted(seeded[k]):
                if ends and d - g <= ends[-1][1] + 1:
                    ends[-1][1] = max(ends[-1][1], min(d + g, highest))
                else:
                    ends.append([max(d - g, lowest), min(d + g, highest)])
            bands += [(k, a, b - a + 1) for a, b in ends]
        for some in _grouped([(len(pairs[k][0]), w) for k, _, w in bands], cigar):
            use = [bands[i] for i in some]
            places = [(max(a, 0), min(a + w + len(pairs[k][0]) - 1, pairs[k][1])) for k, a, w in use]
            texts = [_points(pairs[k][3](lo, hi)) if hi > lo else np.zeros(0, np.int32) for (k, _, _), (lo, hi) in zip(use, places)]
            found = band_batch([_points(pairs[k][0]) for k, _, _ in use], texts, [a - lo for (_, a, _), (lo, _) in zip(use, places)], [w for _, _, w in use], s, cigar)
            for (k, _, _), (lo, _), f in zip(use, places, found):
                f.t_start, f.t_end = f.t_start + lo, f.t_end + lo
                if f.score > best[k].score or (k in gapped and f.score and f.beats(best[k])):
                    best[k] = f
                    gapped.add(k)
    if cigar:
        for f, (q, _, _, text) in zip(best, pairs):
            if f.score and not f.cigar:
                f.cigar = _compared(q[f.q_start : f.q_end], text(f.t_start, f.t_end))
    return best, seeded


def align_whole(queries: list[str], targets: list[str], s: Scoring, cigar: bool = False) -> list[Found]:
    """Best alignment of each query with its whole target: every diagonal is in the band."""
    out = [Found() for _ in queries]
    todo = []
    for i, (q, t) in enumerate(zip(queries, targets)):
        # Without a matrix only a whole exact copy has the greatest score, and its first place is the smallest end.
        at = -1 if s.matrix or not q else t.find(q)
        if at >= 0:
            out[i] = Found(s.match * len(q), 0, len(q), at, at + len(q), f"{len(q)}=" if cigar else "")
        elif q and t:
            todo.append(i)
    for some in _grouped([(len(queries[i]), len(queries[i]) + len(targets[i]) - 1) for i in todo], cigar):
        use = [todo[i] for i in some]
        found = band_batch([_points(queries[i]) for i in use], [_points(targets[i]) for i in use], [1 - len(queries[i]) for i in use], [len(queries[i]) + len(targets[i]) - 1 for i in use], s, cigar)
        for i, f in zip(use, found):
            out[i] = f
    return out


def cigar_of(query: str, target: str, s: Scoring) -> tuple[int, int, int, int, int, str]:
    """(score, q_start, q_end, t_start, t_end, cigar) of one pair."""
    f = align_whole([query], [target], s, cigar=True)[0]
    return f.score, f.q_start, f.q_end, f.t_start, f.t_end, f.cigar


#: Symbols of the parts that a target is fetched by: taking a stretch out of a string costs its whole length.
PART = 512
PLACES = "score int, q_start int, q_end int, t_start int, t_end int, cigar string"


def _columns(found: list[Found]) -> dict:
    return {c: [getattr(f, c) for f in found] for c in ("score", "q_start", "q_end", "t_start", "t_end")} | {"cigar": [f.cigar or None for f in found]}


def smith_waterman(pairs: DataFrame, scoring: Scoring = Scoring(), cigar: bool = True) -> DataFrame:
    """``pairs`` (with q_seq, t_seq) plus PLACES, by the full matrix. Pairs of like size share a batch."""
    keep = [c for c in pairs.columns if c not in ("q_seq", "t_seq")]
    schema = pairs.select(*keep).schema.simpleString()[len("struct<") : -1].replace(":", " ") + ", " + PLACES

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield b[keep].assign(**_columns(align_whole(b["q_seq"].tolist(), b["t_seq"].tolist(), scoring, cigar)))

    return pairs.mapInPandas(run, schema)


def banded(pairs: DataFrame, scoring: Scoring = Scoring(), cigar: bool = True, gaps: bool = True, least: int = 1) -> DataFrame:
    """(query_id, target_id, n_seed_hits, PLACES) of ``pairs`` as attach_bands() gives them; pairs without a true seed go."""
    kinds = dict(pairs.dtypes)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            given, n_hits = [], []
            for q, size, diags, windows in zip(b["q_seq"], b["t_size"], b["diags"], b["windows"]):
                parts = [(int(w["begin"]), w["text"]) for w in windows]

                def text(lo: int, hi: int, parts=parts) -> str:
                    for begin, t in reversed(parts):
                        if begin <= lo:
                            return t[lo - begin : hi - begin]
                    return ""

                given.append((q, int(size), [int(d["diag"]) for d in diags], text))
                n_hits.append({int(d["diag"]): int(d["n"]) for d in diags})
            found, true = align_pairs(given, scoring, cigar, gaps, least)
            out = pd.DataFrame({"query_id": b["query_id"].array, "target_id": b["target_id"].array, "n_seed_hits": [sum(n[d] for d in t) for n, t in zip(n_hits, true)], **_columns(found)})
            yield out[out["score"] > 0]

    return pairs.mapInPandas(run, f"query_id {kinds['query_id']}, target_id {kinds['target_id']}, n_seed_hits long, {PLACES}")


def attach_text(pairs: DataFrame, queries: DataFrame, targets: DataFrame) -> DataFrame:
    """Adds q_seq and t_seq, whole texts. Joined by query first, so a target crosses the network once per task."""
    q = pairs.join(queries.select("query_id", F.col("seq").alias("q_seq")), "query_id")
    return _dealt(q).join(targets.select("target_id", F.col("seq").alias("t_seq")), "target_id")


def _dealt(pairs: DataFrame) -> DataFrame:
    """By target. Pairs are few bytes and much work: a fixed number of partitions keeps them from being coalesced to one task."""
    return pairs.repartition(max(int(pairs.sparkSession.conf.get("spark.sql.shuffle.partitions")), 1), "target_id")


def attach_bands(pairs: DataFrame, queries: DataFrame | None, targets: DataFrame, pad: Callable[[Column], Column]) -> DataFrame:
    """``pairs`` (query_id, target_id, diags: sorted array of (diag, n)) with q_seq, t_size and windows: array of (begin, text).

    The windows hold the target beside every diagonal and ``pad`` symbols more on both sides; diagonals further apart
    have windows of their own, so a repetitive target is cut out only where hits are. Without ``queries`` the pairs have q_seq already.
    """
    q = pairs if queries is None else pairs.join(queries.select("query_id", F.col("seq").alias("q_seq")), "query_id")
    q = q.withColumn("_qn", F.length("q_seq"))
    size = F.length("seq")
    parts = F.transform(F.sequence(F.lit(0), F.greatest(size - 1, F.lit(0)), F.lit(PART)), lambda i: F.substring("seq", i + 1, F.lit(PART)))
    full = _dealt(q).join(targets.select("target_id", parts.alias("_parts"), size.alias("t_size")), "target_id")
    full = full.withColumn("_pad", F.least(pad(F.col("_qn")), F.col("t_size"))).withColumn("_d", F.transform("diags", lambda x: x["diag"]))
    apart = 2 * F.col("_pad") + F.col("_qn")
    many = F.size("_d")
    lows = F.filter("_d", lambda d, i: (i == 0) | (d - F.get("_d", i - 1) > apart))
    highs = F.filter("_d", lambda d, i: (i == many - 1) | (F.get("_d", i + 1) - d > apart))

    def window(lo: Column, hi: Column) -> Column:
        begin = F.greatest(lo - F.col("_pad"), F.lit(0)).cast("int")
        end = F.least(hi + F.col("_pad") + F.col("_qn"), F.col("t_size")).cast("int")
        first = F.floor(begin / PART).cast("int")
        near = F.array_join(F.slice("_parts", first + 1, F.greatest(F.floor((end - 1) / PART).cast("int") - first + 1, F.lit(0))), "")
        return F.struct(begin.alias("begin"), F.substring(near, begin - first * PART + 1, F.greatest(end - begin, F.lit(0))).alias("text"))

    return full.select("query_id", "target_id", "diags", "q_seq", "t_size", F.zip_with(lows, highs, window).alias("windows"))


def beside(pairs: DataFrame, queries: DataFrame, targets: DataFrame) -> DataFrame:
    """One row per pair and diagonal of ``pairs`` (query_id, target_id, diags): n_seed_hits, q_seq and t_seq aligned symbol by symbol."""
    full = attach_bands(pairs, queries, targets, lambda n: F.lit(0))
    rows = full.select("query_id", "target_id", "q_seq", "t_size", "windows", F.explode("diags").alias("d"))
    d = F.col("d.diag")
    a, b = F.greatest(-d, F.lit(0)), F.least(F.length("q_seq"), F.col("t_size") - d)
    w = F.element_at(F.filter("windows", lambda x: x["begin"] <= a + d), -1)
    return rows.select("query_id", "target_id", F.col("d.n").alias("n_seed_hits"), F.substring("q_seq", a + 1, b - a).alias("q_seq"), F.substring(w["text"], a + d - w["begin"] + 1, b - a).alias("t_seq"))
