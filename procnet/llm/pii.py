"""Personal data: exact patterns first, then a linear-chain conditional random field over word shapes.

``base_spans`` finds emails, IP addresses, cards and phones by their patterns, leftmost and non-overlapping per kind,
in time linear in the text. The random field adds what the patterns miss (spelled-out emails, phones without a country
code, spaced or bracketed addresses): it is trained by gradient ascent on a small labelled table and decoded by Viterbi
in padded numpy batches. Its spans must hold a plausible value of their kind and must not touch a base span.

Sequences are the tokens near a digit, an at sign or one of the words "at" and "dot" in either case: a token farther than
REACH tokens from any of them is fixed to "outside", which cuts the chain there.

Null and empty texts have no spans; very long texts are read whole, line by line; ties between labels go to the smaller one. Rows are independent, so repeated rows repeat their spans and an empty table gives
an empty one; other columns are not read by ``find`` and kept unchanged by ``redact``.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import text as T

KINDS = ("email", "ip", "card", "phone")
# The patterns of the four kinds.
DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
IP = re.compile(r"(?<![0-9])[0-9]+(?:\.[0-9]+){3}")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
LOCAL_END = re.compile(r"[A-Za-z0-9._%+-]*\Z")
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def emails(text: str) -> list[tuple[int, int]]:
    """At each at sign: the run of local characters before it, not before the last match's end, and the domain behind it."""
    out, floor, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > floor and text[start - 1] in LOCAL:
            start -= 1
        if start < at and (m := DOMAIN.match(text, at)):
            out.append((start, m.end()))
            floor = m.end()
        else:
            floor = max(floor, at + 1)
        at = text.find("@", max(at + 1, floor))
    return out


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) in code points, by start and then kind."""
    out = [(a, 0, b) for a, b in emails(text)] if "@" in text else []
    for m in IP.finditer(text):
        if all(int(p[-4:]) < 256 and len(p.lstrip("0")) < 4 for p in m[0].split(".")):
            out.append((m.start(), 1, m.end()))
    for m in CARD.finditer(text):
        if 14 <= len(d := digits(m[0])) <= 19 and luhn(d):
            out.append((m.start(), 2, m.end()))
    if "+" in text:
        out += [(m.start(), 3, m.end()) for m in PHONE.finditer(text) if 10 <= len(digits(m[0])) <= 15]
    return sorted(out)


# The random field.

TOKEN = re.compile(r"[0-9]+|[^\W\d_]+|\S")
REACH = 6
LABELS = 1 + 2 * len(KINDS)  # outside, then begin and inside of each kind
#: What a line must hold to have tokens for the field.
HOT = re.compile(r"[0-9@]|(?<![^\W\d_])(?:at|dot)(?![^\W\d_])", re.IGNORECASE)
#: Words that matter by themselves; all others enter by their shape.
CUES = frozenset("at dot com org net edu mail email e phone tel call fax mobile ip host address card visa number no".split())


def shape(token: str) -> str:
    c = token[0]
    if "0" <= c <= "9":
        n = len(token)
        return f"d{n if n <= 4 else 5 if n <= 7 else 8 if n <= 13 else 14 if n <= 19 else 20}" + ("s" if n <= 3 and int(token) < 256 else "")
    if c.isalpha():
        low = token.lower()
        return "w:" + low if low in CUES else "w" + ("A" if token.isupper() else "Aa" if c.isupper() else "a") + str(min(len(token), 4))
    return "p" + c


def observe(tokens: list[tuple[int, int]], text: str) -> list[list[str]]:
    """The features of each token: shapes around it and whether space stands before them."""
    s = ["<", "<", *(shape(text[a:b]) for a, b in tokens), ">", ">"]
    gap = [0, 0, *(int(i == 0 or tokens[i - 1][1] < tokens[i][0]) for i in range(len(tokens))), 1, 1]
    out = []
    for i in range(2, len(tokens) + 2):
        g, h = gap[i], gap[i + 1]
        out.append(["b", f"0{s[i]}", f"-{s[i - 1]}{g}", f"+{s[i + 1]}{h}", f"={s[i - 2]}", f"#{s[i + 2]}", f"-0{s[i - 1]}{g}{s[i]}", f"0+{s[i]}{h}{s[i + 1]}", f"*{s[i - 1]}{g}{s[i]}{h}{s[i + 1]}", f"2{s[i]}{s[i + 1]}{s[i + 2]}", f"3{s[i - 2]}{s[i - 1]}{s[i]}"])
    return out


def chains(text: str) -> list[list[tuple[int, int]]]:
    """The runs of tokens within reach of a digit, an at sign or the words at and dot, on one line each."""
    out, at = [], 0
    for line in text.split("\n"):
        if HOT.search(line):
            tokens = [(at + m.start(), at + m.end()) for m in TOKEN.finditer(line)]
            hot = np.array([text[a] in "0123456789@" or text[a:b].lower() in ("at", "dot") for a, b in tokens])
            if hot.any():
                near = np.convolve(hot, np.ones(2 * REACH + 1, int))[REACH:-REACH] > 0
                edge = np.flatnonzero(np.diff(np.concatenate(([0], near.view(np.int8), [0]))))
                out += [tokens[a:b] for a, b in edge.reshape(-1, 2)]
        at += len(line) + 1
    return out


def allowed() -> np.ndarray:
    """Transitions that the labels permit: inside follows begin or inside of its kind."""
    ok = np.ones((LABELS, LABELS), bool)
    for k in range(len(KINDS)):
        inside = 2 + 2 * k
        ok[:, inside] = False
        ok[[1 + 2 * k, inside], inside] = True
    return ok


def soft(x: np.ndarray, axis: int) -> np.ndarray:
    top = x.max(axis, keepdims=True)
    return np.log(np.exp(x - top).sum(axis)) + top.squeeze(axis)


class Field:
    """Weights of a trained field: feature -> row of ``emit``; ``move`` between labels."""

    def __init__(self, names: dict[str, int], emit: np.ndarray, move: np.ndarray) -> None:
        self.names, self.emit, self.move = names, emit, move

    def scores(self, seqs: list[list[list[str]]]) -> tuple[np.ndarray, np.ndarray]:
        n, most = np.array([len(s) for s in seqs]), max(len(s) for s in seqs)
        out = np.zeros((len(seqs), most, LABELS))
        for i, s in enumerate(seqs):
            for t, feats in enumerate(s):
                rows = [self.names[f] for f in feats if f in self.names]
                out[i, t] = self.emit[rows].sum(0) if rows else 0.0
        return out, n

    def viterbi(self, seqs: list[list[list[str]]]) -> list[list[int]]:
        """The best labels of each sequence; a batch is padded to its longest."""
        e, n = self.scores(seqs)
        first = e[:, 0].copy()
        first[:, 2::2] = -1e9
        best, back = first, np.zeros(e.shape, np.int8)
        lasts = [best]
        for t in range(1, e.shape[1]):
            step = best[:, :, None] + self.move
            back[:, t] = step.argmax(1)
            best = step.max(1) + e[:, t]
            lasts.append(best)
        out = []
        for i, m in enumerate(n):
            y = [int(lasts[m - 1][i].argmax())]
            for t in range(m - 1, 0, -1):
                y.append(int(back[i, t, y[-1]]))
            out.append(y[::-1])
        return out


def train(rows: list[tuple[str, list[tuple[int, int, int]]]], steps: int = 120, rate: float = 0.15, l2: float = 2e-3) -> Field:
    """Gradient ascent (with adaptive steps) on the conditional likelihood. rows: text and its (start, kind, end) spans."""
    seqs, gold = [], []
    for text, spans in rows:
        for tokens in chains(text):
            y = []
            for a, b in tokens:
                hit = next(((s, k) for s, k, e in spans if s <= a and b <= e), None)
                y.append(0 if hit is None else 1 + 2 * hit[1] + (a > hit[0]))
            seqs.append(observe(tokens, text))
            gold.append(y)
    names: dict[str, int] = {}
    for s in seqs:
        for feats in s:
            for f in feats:
                names.setdefault(f, len(names))
    bar = np.where(allowed(), 0.0, -1e9)
    if not seqs:
        return Field(names, np.zeros((1, LABELS)), bar)
    n, most, width = np.array([len(s) for s in seqs]), max(map(len, seqs)), len(seqs[0][0])
    at = np.full((len(seqs), most, width), len(names))
    y = np.zeros((len(seqs), most), int)
    for i, s in enumerate(seqs):
        at[i, : len(s)] = [[names[f] for f in feats] for feats in s]
        y[i, : len(s)] = gold[i]
    live = np.arange(most) < n[:, None]
    w, move = np.zeros((len(names) + 1, LABELS)), np.zeros((LABELS, LABELS))
    gw2, gm2 = np.full(w.shape, 1e-8), np.full(move.shape, 1e-8)
    one = np.eye(LABELS)
    for _ in range(steps):
        e, m = w[at].sum(2), move + bar
        f = np.zeros(e.shape)
        f[:, 0] = e[:, 0] + np.where(np.arange(LABELS) % 2 == 0, -1e9, 0.0) * (np.arange(LABELS) > 0)
        for t in range(1, most):
            f[:, t] = np.where(live[:, t, None], soft(f[:, t - 1, :, None] + m, 1) + e[:, t], f[:, t - 1])
        z = soft(f[:, -1], 1)
        b = np.zeros(e.shape)
        pair = np.zeros((LABELS, LABELS))
        for t in range(most - 1, 0, -1):
            ahead = m + (e[:, t] + b[:, t])[:, None, :]
            p = np.exp(f[:, t - 1, :, None] + ahead - z[:, None, None]) * live[:, t, None, None]
            pair += p.sum(0)
            b[:, t - 1] = np.where(live[:, t, None], soft(ahead, 2), 0.0)
        p = np.exp(f + b - z[:, None, None]) * live[:, :, None]
        diff = (one[y] * live[:, :, None] - p).reshape(-1, LABELS)
        gw = np.zeros(w.shape)
        for k in range(width):
            np.add.at(gw, at[:, :, k].ravel(), diff)
        seen = np.zeros(move.shape)
        both = live[:, 1:]
        np.add.at(seen, (y[:, :-1][both], y[:, 1:][both]), 1)
        gw -= l2 * len(seqs) * w
        gw[-1] = 0
        gm = seen - pair - l2 * len(seqs) * move
        gw2 += gw * gw
        gm2 += gm * gm
        w += rate * gw / np.sqrt(gw2)
        move += rate * gm / np.sqrt(gm2)
    return Field(names, w[:-1], move + bar)


def labelled(n: int = 700, seed: int = 11) -> list[tuple[str, list[tuple[int, int, int]]]]:
    """A small labelled table: sentences around values of each kind in the forms that patterns miss or find, and look-alikes."""
    r = np.random.default_rng(seed)
    some = lambda *x: x[r.integers(len(x))]
    num = lambda k: "".join(map(str, r.integers(0, 10, k)))
    word = lambda: "".join(r.choice(list("abcdefghilmnoprstuv"), r.integers(2, 9)))
    talk = lambda k: " ".join(word() for _ in range(k))
    octet = lambda: str(r.integers(0, 256))

    def card(sep: str) -> str:
        d = num(15)
        d += next(c for c in "0123456789" if luhn(d + c))
        return sep.join(d[i : i + 4] for i in range(0, 16, 4))

    kinds = (
        lambda: (0, f"{word()}{some('.', '_', '')}{some(word(), num(2))} at {word()} dot {some('com', 'org', 'net')}"),
        lambda: (0, f"{word()}{some('.', '-')}{word()} [at] {word()} [dot] {some('com', 'edu')}"),
        lambda: (0, f"{word()}.{num(2)}@{word()}{num(1)}.{word()}.{some('com', 'org')}"),
        lambda: (0, f"{word()} @ {word()} . {some('com', 'net')}"),
        lambda: (1, some(" . ", "[.]").join(octet() for _ in range(4))),
        lambda: (1, ".".join(octet() for _ in range(4))),
        lambda: (2, card(some("", " ", "-", ".", " - "))),
        lambda: (3, f"+{some('1', '44', '49')} ({num(3)}) {num(3)}-{num(4)}"),
        lambda: (3, f"({num(3)}) {num(3)}{some('-', ' ', '.')}{num(4)}"),
        lambda: (3, f"{num(3)}{some('-', '.')}{num(3)}{some('-', '.')}{num(4)}"),
    )
    decoys = (
        lambda: f"{r.integers(1900, 2100)}-{r.integers(1, 13):02d}-{r.integers(1, 29):02d}", lambda: f"{num(2)}:{num(2)}", lambda: f"{num(2)}.{num(2)}", lambda: f"{num(1)}.{num(1)}.",
        lambda: num(int(r.integers(1, 9))), lambda: num(16), lambda: num(10), lambda: f"v{num(1)}.{num(1)}.{num(1)}", lambda: f"token={word()}{num(3)}{word()}{num(2)}", lambda: f"{num(3)},{num(3)}",
        lambda: f"at {word()}", lambda: f"@{word()}", lambda: f"{word()} at {word()} {word()}", lambda: f"{num(4)}-{num(4)}", lambda: f"{word().upper()}{num(2)}{word().upper()}", lambda: f"{num(3)}-{num(2)}-{num(4)}",
        lambda: f"{num(1)}. {word()}", lambda: f"({num(4)})", lambda: f"{num(1)}/{num(1)}",
    )
    rows = []
    for i in range(n):
        before, after = talk(r.integers(0, 6)), talk(r.integers(0, 6))
        before = before + " " if before else ""
        after = some(" ", ", ", ". ", " ") + after if after else some("", ".")
        if i % 5 < 3:
            kind, value = kinds[i % len(kinds) if i % 2 else r.integers(len(kinds))]()
            cue = some("", "", {0: "mail ", 1: "host ", 2: "card ", 3: "call "}[kind])
            text = before + cue + value + after
            start = len(before + cue)
            rows.append((text, [(start, kind, start + len(value))]))
        else:
            rows.append((before + decoys[r.integers(len(decoys))]() + after, []))
    # addresses once more below a further domain, then all that are spelled out and their look-alikes in upper case
    deep = [(t.replace(m[0], f"at mail.{m[1]} dot"), [(a, k, b + 5) for a, k, b in spans]) for t, spans in rows if spans and (m := re.search(r"\bat (\w+) dot", t))]
    rows += deep
    return rows + [(t.upper(), spans) for t, spans in rows if re.search(r"\bat\b", t) and all(k == 0 for _, k, _ in spans)]


def plausible(kind: int, value: str) -> bool:
    """Whether a decoded span can be a value of its kind; stricter than the field, so that clean text stays clean."""
    d = digits(value)
    if kind == 0:
        return bool(re.search(r"\w\W+at\W+\w+(?:[.-]\w+)*(?:\W+dot\W+\w+)*\W+dot\W+[a-z]{2,6}\W?\Z|\w\s*@\s*\w+\s*\.\s*[a-z]{2,6}\Z", value, re.IGNORECASE))
    if kind == 1:
        return len(p := re.findall("[0-9]+", value)) == 4 and all(len(x) < 4 and int(x) < 256 for x in p)
    if kind == 2:
        return 14 <= len(d) <= 19 and luhn(d)
    return bool(re.fullmatch(r"\(?[0-9]{3}\)?[-. ]{0,2}[0-9]{3}[-. ][0-9]{4}|\+?[0-9][-. ()0-9]{9,22}[0-9]", value)) and 10 <= len(d) <= 15 and d != value


def all_spans(texts: list[str], field: Field, batch: int = 512) -> list[tuple[list, list]]:
    """(base spans, all spans) of each text."""
    base = [base_spans(t) for t in texts]
    more: list[list] = [[] for _ in texts]
    todo = [(i, c) for i, t in enumerate(texts) for c in chains(t)]
    todo.sort(key=lambda x: len(x[1]))
    at = 0
    while at < len(todo):  # a batch holds sequences of like length, and fewer of them if they are long
        part = todo[at : at + max(1, min(batch, 60_000 // max(1, len(todo[min(at + batch, len(todo)) - 1][1]))))]
        at += len(part)
        for (i, tokens), y in zip(part, field.viterbi([observe(c, texts[j]) for j, c in part]), strict=True):
            t = 0
            while t < len(y):
                if y[t] % 2 == 1:
                    end = t + 1
                    while end < len(y) and y[end] == y[t] + 1:
                        end += 1
                    a, b, kind = tokens[t][0], tokens[end - 1][1], (y[t] - 1) // 2
                    if plausible(kind, texts[i][a:b]) and not any(a < e and s < b for s, _, e in base[i]):
                        more[i].append((a, kind, b))
                    t = end
                else:
                    t += 1
    return [(b, sorted(b + m)) for b, m in zip(base, more, strict=True)]


def said(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def trained(docs: DataFrame, table: DataFrame | None, most_rows: int):
    """The field, broadcast. table: text and spans (array of start, kind, end); at most most_rows of its rows are used."""
    if table is None:
        rows = labelled()
    else:
        rows = [(r["text"] or "", [tuple(s) for s in r["spans"] or []]) for r in table.orderBy(F.xxhash64("text"), "text").limit(most_rows).collect()]
    field = train(rows)
    return docs.sparkSession.sparkContext.broadcast((field.names, field.emit, field.move))


def find(docs: DataFrame, table: DataFrame | None = None, text: str = "text", key: str = "doc_id", most_rows: int = 5000) -> DataFrame:
    """Counts and digest of the base spans, the list of all spans of each row and their number."""
    sent = trained(docs, table, most_rows)
    names = ["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_spans"]

    def run(batches):
        field = Field(*sent.value)
        for batch in batches:
            got = all_spans([t or "" for t in batch.column(1).to_pylist()], field)
            counts = [pa.array([sum(s[1] == k for s in b) for b, _ in got], pa.int64()) for k in range(len(KINDS))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *counts, pa.array([hashlib.sha256(said(b).encode()).hexdigest() for b, _ in got]), pa.array([said(a) for _, a in got]), pa.array([len(a) for _, a in got], pa.int64())], names)

    d = docs.selectExpr(f"cast(`{key}` as long) as doc_id", f"cast(`{text}` as string) as text")
    return d.mapInArrow(T.tidy(run), "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_spans long")


def redact(docs: DataFrame, table: DataFrame | None = None, text: str = "text", most_rows: int = 5000) -> DataFrame:
    """The same rows and columns; each span of the text is replaced by its kind in angle brackets. Null stays null."""
    sent, place = trained(docs, table, most_rows), docs.columns.index(text)

    def run(batches):
        field = Field(*sent.value)
        for batch in batches:
            texts = batch.column(place).to_pylist()
            out = []
            for t, (_, spans) in zip(texts, all_spans([t or "" for t in texts], field), strict=True):
                parts, at = [], 0
                for a, k, b in spans:
                    if a >= at:
                        parts += [t[at:a], f"<{KINDS[k].upper()}>"]
                    elif b > at:
                        pass  # overlaps the span before: what is left of it goes, too
                    at = max(at, b)
                out.append(None if t is None else "".join([*parts, t[at:]]) if spans else t)
            cols = batch.columns
            cols[place] = pa.array(out, batch.schema.field(place).type)
            yield pa.RecordBatch.from_arrays(cols, schema=batch.schema)

    return docs.mapInArrow(T.tidy(run), docs.schema)
