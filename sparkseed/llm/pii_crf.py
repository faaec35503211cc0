"""Personal data: four base patterns, and a linear-chain conditional random field for secrets.

Base spans (e-mail, IP address, card, phone) come from fixed patterns. The random field labels the words
of every line O, B or I from word-shape features only (letter case, digits, punctuation, length, and
the shapes of both neighbours), is trained on a small labelled table by maximum likelihood (``labelled_table`` makes one by rule, ``labelled_rows`` takes one's own), and is
decoded by Viterbi over all lines of a batch at once, in numpy. Its spans are of kind ``secret``; one
that touches a base span is left out, so base spans always stay.

Defined results: null and empty texts have no span; offsets are code points, end exclusive; equal texts
give equal spans, so repeated rows do; a very long text or line costs linear time and bounded memory per block; an empty table gives an
empty result; extra columns pass through, but one called pii (or masked_text) is replaced.
"""

from __future__ import annotations

import random
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Shield, bounded_batches, give_back

KINDS = ("email", "ip", "card", "phone", "secret")

_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])[0-9]+(?:\.[0-9]+){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile("[0-9]")


def _emails(text: str) -> list[tuple[int, int]]:
    """Each match has one @ right after a run of local characters, so looking at every @ once is the leftmost scan."""
    out, last, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            out.append((start, m.end()))
        last = m.end() if m else at + 1
        at = text.find("@", last)
    return out


def _luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def base_spans(text: str) -> list[tuple[str, int, int]]:
    out = [("email", a, b) for a, b in _emails(text)]
    if _DIGIT.search(text):
        out += [("ip", m.start(), m.end()) for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m[0].split("."))]
        for m in _CARD.finditer(text):
            digits = m[0].replace(" ", "").replace("-", "")
            if 13 <= len(digits) <= 19 and _luhn(digits):
                out.append(("card", m.start(), m.end()))
        for m in _PHONE.finditer(text):
            if 9 <= len(_DIGIT.findall(m[0])) <= 15:
                out.append(("phone", m.start(), m.end()))
    return out


# --- word shapes -------------------------------------------------------------------------------------

_CLASS = np.zeros(256, np.uint8)  # 1 white space, 2 lower, 3 upper, 4 digit, 5 quote, 6 assignment, 7 other sign
_CLASS[[32, *range(9, 14)]] = 1
_CLASS[33:127] = 7
_CLASS[97:123], _CLASS[65:91], _CLASS[48:58] = 2, 3, 4
_CLASS[[34, 39, 96]], _CLASS[[58, 61]] = 5, 6
#: Word lengths that open a new length class.
_LENGTHS = np.array([2, 4, 8, 12, 16, 20, 28, 40])
#: Shape number: lower, upper, digit, quote, assignment, other sign present (6 bits), digits a fifth or more (1 bit), length class (9).
N_SHAPES = (1 << 7) * (len(_LENGTHS) + 1)


def _classes(codes: np.ndarray) -> np.ndarray:
    return np.where(codes < 256, _CLASS[np.minimum(codes, 255)], 2).astype(np.uint8)


def words(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, ends, shape numbers) of the words among code points."""
    kind = _classes(codes)
    edge = np.diff(np.concatenate(([0], (kind != 1).view(np.int8), [0])))
    starts, ends = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    if not len(starts):
        return starts, ends, starts
    bits = np.bitwise_or.reduceat((np.uint8(1) << kind).astype(np.uint8), starts) >> 2  # white space in between adds bit 1 only
    size = ends - starts
    digits = np.add.reduceat((kind == 4).astype(np.int32), starts)
    shape = bits.astype(np.int64) | ((digits * 5 >= size) & (digits > 0)).astype(np.int64) << 6
    return starts, ends, shape + (np.searchsorted(_LENGTHS, size, side="right") << 7)


def _features() -> np.ndarray:
    """Shape number -> features: bias, presence bits, much digits, length class, case-digit mix by length class."""
    s = np.arange(N_SHAPES)
    length = s >> 7
    mix = ((s & 4) > 0) & ((s & 3) > 0)
    cols = [np.ones(N_SHAPES), *(((s >> b) & 1).astype(float) for b in range(7))]
    cols += [(length == c).astype(float) for c in range(len(_LENGTHS) + 1)]
    cols += [((length == c) & mix).astype(float) for c in range(len(_LENGTHS) + 1)]
    cols += [(((s & 127) == v).astype(float)) for v in (2, 4, 6, 70, 36, 69)]
    cols += [((s & 16) > 0) & mix, (s & 24) == 16, ((s & 8) > 0) & mix]
    return np.stack([np.asarray(c, float) for c in cols], 1)


# --- the random field --------------------------------------------------------------------------------

LABELS = "OBI"
#: Transitions that no labelling can use: I only follows B or I.
_BANNED = np.array([[0, 0, 1], [0, 0, 0], [0, 0, 0]], bool)


def _lse(x: np.ndarray, axis: int) -> np.ndarray:
    m = x.max(axis)
    return m + np.log(np.exp(x - np.expand_dims(m, axis)).sum(axis))


class ShapeField:
    """own, before, after: score tables [shape, label]; move: transition scores."""

    def __init__(self, own, before, after, move):
        self.own, self.before, self.after, self.move = own, before, after, np.where(_BANNED, -1e9, move)

    @classmethod
    def train(cls, table: list[tuple[str, list[tuple[int, int]]]], rounds: int = 250, rate: float = 0.5, l2: float = 1e-3) -> ShapeField:
        """``table``: (line, spans of secrets in code points). All lines advance together, padded to the longest."""
        phi, k = _features(), 3
        rows = []
        for line, spans in table:
            starts, ends, shape = words(np.frombuffer(line.encode("utf-32-le"), np.uint32))
            y = np.zeros(len(starts), np.int64)
            for a, b in spans:
                inside = np.flatnonzero((starts < b) & (ends > a))
                y[inside], y[inside[:1]] = 2, 1
            if len(y):
                rows.append((shape, y))
        n, longest = len(rows), max(len(y) for _, y in rows)
        size = np.array([len(y) for _, y in rows])
        shape, label = np.zeros((n, longest), np.int64), np.zeros((n, longest), np.int64)
        for i, (s, y) in enumerate(rows):
            shape[i, : len(s)], label[i, : len(y)] = s, y
        live = np.arange(longest) < size[:, None]
        inner = live[:, 1:]  # words with a word before them
        truth = np.eye(k)[label] * live[..., None]
        moved = np.zeros((k, k))
        np.add.at(moved, (label[:, :-1][inner], label[:, 1:][inner]), 1)

        def by_shape(at: np.ndarray, err: np.ndarray) -> np.ndarray:
            return phi.T @ np.stack([np.bincount(at, err[:, c], N_SHAPES) for c in range(k)], 1)

        w, move = np.zeros((3, phi.shape[1], k)), np.zeros((k, k))
        grad_sum, move_sum = np.full_like(w, 1e-8), np.full_like(move, 1e-8)
        for _ in range(rounds):
            own, before, after = (phi @ w[j] for j in range(3))
            trans = np.where(_BANNED, -1e9, move)
            x = own[shape]
            x[:, 1:] += before[shape[:, :-1]] * inner[..., None]
            x[:, :-1] += after[shape[:, 1:]] * inner[..., None]
            x[:, 0, 2] = -1e9
            f, b = np.zeros_like(x), np.zeros_like(x)
            f[:, 0] = x[:, 0]
            for t in range(1, longest):
                f[:, t] = np.where(live[:, t, None], x[:, t] + _lse(f[:, t - 1, :, None] + trans, 1), f[:, t - 1])
            for t in range(longest - 2, -1, -1):
                b[:, t] = np.where(live[:, t + 1, None], _lse(trans + (x[:, t + 1] + b[:, t + 1])[:, None], 2), 0)
            z = _lse(f[:, -1], 1)
            err = truth - np.exp(f + b - z[:, None, None]) * live[..., None]
            g = np.stack([by_shape(shape[live], err[live]), by_shape(shape[:, :-1][inner], err[:, 1:][inner]), by_shape(shape[:, 1:][inner], err[:, :-1][inner])]) - l2 * w * n
            pair = np.exp(f[:, :-1, :, None] + trans + (x[:, 1:] + b[:, 1:])[:, :, None] - z[:, None, None, None])
            gm = moved - pair[inner].sum(0) - l2 * move * n
            grad_sum += g * g
            move_sum += gm * gm
            w += rate * g / np.sqrt(grad_sum)
            move += rate * gm / np.sqrt(move_sum)
        return cls(*(phi @ w[j] for j in range(3)), move)

    def decode(self, shape: np.ndarray, line: np.ndarray) -> np.ndarray:
        """Best label of every word. ``line``: number of the line of each word, ascending. All lines advance together."""
        n = len(shape)
        x = self.own[shape]
        joined = line[1:] == line[:-1]
        x[1:] += self.before[shape[:-1]] * joined[:, None]
        x[:-1] += self.after[shape[1:]] * joined[:, None]
        first = np.flatnonzero(np.concatenate(([True], ~joined)))
        size = np.diff(np.concatenate((first, [n])))
        order = np.argsort(-size, kind="stable")
        first, size = first[order], size[order]
        back = np.zeros((n, 3), np.int8)
        best = x[first].copy()
        best[:, 2] = -1e9
        live = np.searchsorted(-size, -np.arange(1, size[0] + 1), side="right")  # lines with at least t words
        final = np.empty((len(first), 3))
        for t in range(1, size[0]):
            m = live[t]
            final[m : len(best)] = best[m:]
            step = best[:m, :, None] + self.move[None]
            pick = step.argmax(1)
            at = first[:m] + t
            back[at] = pick
            best = np.take_along_axis(step, pick[:, None, :], 1)[:, 0] + x[at]
        final[: len(best)] = best
        out = np.zeros(n, np.int8)
        now = final.argmax(1)
        last = first + size - 1
        out[last] = now
        for t in range(size[0] - 1, 0, -1):
            m = live[t]
            at = first[:m] + t
            out[at - 1] = back[at, out[at]]
        return out

    def spans(self, texts: list[str]) -> list[list[tuple[int, int]]]:
        """Secret spans of each text; outer quotes, brackets and sentence signs are cut off, a key before = or : too."""
        found: list[list[tuple[int, int]]] = [[] for _ in texts]
        codes = np.frombuffer("\n".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
        starts, ends, shape = words(codes)
        if not len(starts):
            return found
        base = np.cumsum([0, *(len(t) + 1 for t in texts)])
        line = np.searchsorted(np.flatnonzero(codes == 10), starts)
        label = self.decode(shape, line)
        opens = np.flatnonzero(label == 1)
        for i in opens:
            j = i + 1
            while j < len(label) and label[j] == 2 and line[j] == line[i]:
                j += 1
            d = int(np.searchsorted(base, starts[i], side="right")) - 1
            a, b = int(starts[i] - base[d]), int(ends[j - 1] - base[d])
            piece = texts[d][a:b]
            cut = max(piece.rfind("="), piece.rfind(":"), piece.rfind(" ")) + 1
            rest = piece[cut:] if any(c.isdigit() for c in piece[cut:]) else piece
            a += len(piece) - len(rest)
            trimmed = rest.strip("\"'`()[]{}<>,;.!?")
            if trimmed:
                a += rest.find(trimmed)
                found[d].append((a, a + len(trimmed)))
        return found


#: Lines without a secret that the table is made from; digits are drawn anew in each copy.
PLAIN = [
    "the report on water use was read by all of them", "Le conseil de la ville a voté hier soir, sans débat.", "In 2019 the team of 25 people moved to Block 7.", "Die Strecke ist 1250 km lang und 300 Jahre alt.",
    "call +1 (212) 555-0142 for the desk or write to desk.04@mail2.example.com today", "host 10.20.30.40 answers on port 8080 since 12:30", "card 4111111111111111 was used twice, 5500 0000 0000 0004 once",
    "Licensed under CC BY-NC 4.0.", "Apache License, Version 2.0.", "GNU General Public License, version 3.", "see https://www.example.org/en/825?page=2 for more", "and 1,250.00 euros were paid on 2021-03-04 at 10:45:00",
    "ALL CAPS HEADLINE WITH WORDS!!", "name | place | 42 | 1999 | yes", "words*** with### signs%%% after&&& them$$$", "un mot très long: anticonstitutionnellement est là", "x = y and a: b or c=d",
    '"a quoted remark" said the mayor, \'so it is\'', "El barrio 12 tiene 3.400 vecinos y 2 plazas.", "the MP3 file, the H264 film and the A4 sheet", "v2.3.1 came after v2.3.0-rc1 in May", "total=1500 and rate=0.75; size: 20x30cm",
    "Mr. O'Neill-Smith wrote to McDonald and DeVries", "ISBN 978-3-16-148410-0 is in room B12", "well-known, so-called state-of-the-art self-made things", "getValue() returns the itemCount of myList",
    "Internationalisation is long. Unverantwortlichkeit too, Responsabilidades.", "Notwithstanding that, Untersuchungsausschuss and Straßenbahnhaltestelle met.", "Anticonstitutionnellement, Incomprensiblemente: Counterrevolutionaries!", "Wherever Understandable things Happen, Telecommunication",
    "Fußgängerübergänge \"Misunderstandings\" (Characteristically)", "Environmentalism", "Gleichberechtigung.", "Conversaciones y Investigaciones, Développements",
]
#: Lines around a secret, which stands for the sign ``@@``.
AROUND = [
    "the key @@ was found in the log", "avec @@ dans le texte", "und @@ stand dort.", "use @@ for that, please", "la clave @@ no sirve", "set password=@@ and restart", "das password=@@ ist alt", "con password=@@ en la línea",
    "pwd:@@ here", 'token = "@@" thus', 'le token = "@@" est', 'el token = "@@" y', "secret: @@ end", "bearer @@ sent", "api_key=@@ ok", "hash @@ listed", "@@ is mine", "the last one is @@", "(@@)", "key='@@', next", "@@",
]


def _secret(draw: random.Random) -> str:
    """A made-up key, token or password of a public form."""
    some = lambda signs, n: "".join(draw.choice(signs) for _ in range(n))
    low, up, num = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
    kind = draw.randrange(8)
    if kind < 2:
        return draw.choice(["AKIA", "ASIA"]) + some(up + num, 16)
    if kind < 5:
        return some("abcdef" + num, draw.choice([12, 16, 18, 24, 32, 40, 64]))
    if kind == 5:
        return draw.choice(["ghp_", "sk_live_", "xoxb-", "AIza", ""]) + some(low + up + num, draw.choice([24, 32, 36]))
    if kind == 6:
        return some(low + num, draw.choice([10, 12, 16, 20]))
    return some(low + up + num, draw.choice([8, 10, 14])) + some("!#%&*+_-", 1) + some(num, 2)


def labelled_table(lines: int = 400, seed: int = 1) -> list[tuple[str, list[tuple[int, int]]]]:
    """The small labelled table, (line, spans of secrets): half of ``lines`` plain with their digits drawn anew, half around a made-up secret."""
    draw = random.Random(seed)
    out: list[tuple[str, list[tuple[int, int]]]] = []
    for i in range(lines):
        if i % 2:
            head, tail = draw.choice(AROUND).split("@@")
            secret = _secret(draw)
            out.append((head + secret + tail, [(len(head), len(head) + len(secret))]))
        else:
            out.append((_DIGIT.sub(lambda m: draw.choice("0123456789"), PLAIN[i // 2 % len(PLAIN)]), []))
    return out


def labelled_rows(table: DataFrame, line: str = "line", spans: str = "spans", most: int = 20_000) -> list[tuple[str, list[tuple[int, int]]]]:
    """A labelled table of one's own, (line, array of (start, end)), for ``train``. More than ``most`` rows are an error: the field is fitted on the driver."""
    rows = table.select(F.col(line).alias("line"), F.col(spans).alias("spans")).where(F.col("line").isNotNull()).limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"more than {most} labelled rows")
    return [(r["line"], [(int(a), int(b)) for a, b in r["spans"] or []]) for r in rows]


def all_spans(texts: list[str], field: ShapeField) -> list[list[tuple[str, int, int]]]:
    """Base spans, then the field's spans that touch none of them; by kind as in KINDS, then start."""
    out = []
    for text, secrets in zip(texts, field.spans(texts)):
        base = base_spans(text)
        base += [("secret", a, b) for a, b in secrets if not any(a < y and x < b for _, x, y in base)]
        out.append(sorted(base, key=lambda s: (KINDS.index(s[0]), s[1])))
    return out


def _blocks(values: list[str], chars: int) -> Iterator[list[str]]:
    block, size = [], 0
    for v in values:
        if block and size + len(v) > chars:
            yield block
            block, size = [], 0
        block.append(v)
        size += len(v)
    if block:
        yield block


def masked(text: str, spans: list[tuple[str, int, int]]) -> str:
    """``text`` with each span replaced by its kind in square brackets; overlapping spans become one, named by the earliest."""
    out, at = [], 0
    for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        if a >= at:
            out += [text[at:a], f"[{kind}]"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def find(docs: DataFrame, field: ShapeField, text: str = "text", mask: bool = False, block_chars: int = 1 << 19) -> DataFrame:
    """``docs`` with ``pii``: array of (kind, start, end); with ``mask`` also ``masked_text`` (null where nothing was found)."""
    schema = "pii array<struct<kind: string, start: long, end: long>>, masked_text string"

    @F.pandas_udf(schema)
    def spans(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            found, hidden = [], []
            for block in _blocks(["" if t is None else t for t in batch], block_chars):
                for t, s in zip(block, all_spans(block, field)):
                    found.append([{"kind": k, "start": a, "end": b} for k, a, b in s])
                    hidden.append(masked(t, s) if s and mask else None)
            yield pd.DataFrame({"pii": found, "masked_text": hidden})
        give_back()

    held = Shield(bounded_batches(docs))
    out = held.df.withColumn("_pii", spans(F.col(held.of(text))))
    return held.back(out, {c: F.col(f"_pii.{c}") for c in ("pii", *(["masked_text"] if mask else []))})


def mask_documents(docs: DataFrame, field: ShapeField) -> DataFrame:
    """Columns as in ``docs``: texts with their personal data masked, n_chars renewed where that happened."""
    held = Shield(docs)
    own = held.of("text")
    out = find(held.df, field, own, mask=True)
    hit = F.col("masked_text").isNotNull()
    new = {"text": F.coalesce("masked_text", own)}
    if held.has("n_chars"):
        new["n_chars"] = F.when(hit, F.length("masked_text").cast("long")).otherwise(F.col(held.of("n_chars")))
    return held.back(out, new)


def query(spark, sf_dir: str) -> DataFrame:
    from .common import documents

    found = find(documents(spark, sf_dir).select("doc_id", "text"), ShapeField.train(labelled_table()))
    written = lambda keep: F.array_join(F.transform(F.filter("pii", keep), lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    is_kind = lambda k: lambda s: s["kind"] == k
    counts = [F.size(F.filter("pii", is_kind(k))).cast("long").alias(f"n_{k}") for k in KINDS]
    return found.select("doc_id", *counts, F.size("pii").cast("long").alias("n_spans"), F.sha2(written(lambda s: s["kind"] != "secret"), 256).alias("base_sha256"), written(lambda s: F.lit(True)).alias("spans"))
