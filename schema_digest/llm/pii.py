"""Personal data: fixed patterns, and a linear-chain conditional random field over word shapes that adds spans.

The field is trained on a small labelled table (`labelled_table`, made by rule from a seed) by gradient ascent on the
exact log-likelihood. Its features are word shapes of a token and its neighbours. It reads the tokens around every
digit, @, (at) or [at] of a text (REACH characters to either side, whole tokens), all of them, and is decoded by Viterbi in numpy over batches of such
sequences of similar length. A decoded span is added if it overlaps no span of the patterns and satisfies its kind's
own test (digits, checksum, parts); spans of the patterns always stay.

Plan: one pass, no shuffle; the weights go out with the task.

Defined cases: a null text is empty and has no spans; offsets are code points, end exclusive; the time of every
pattern is linear in the text, however long its runs of digits; added addresses with no word between them can be one span.
"""

from __future__ import annotations

import random
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import batch, carried, with_row
from .kernels import give_back, slices

#: The kinds in the order in which spans of one start are listed.
KINDS = ("email", "ip", "card", "phone")
REACH = 48
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9]++(?:[\x20-][0-9]++)*+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
#: Every span that `valid` accepts has one of these.
_TRIGGER = re.compile(r"[0-9@]+|(?i:[(\[]at[)\]])")
_TOKEN = re.compile(r"\S+")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        n = ord(c) - 48
        total += n if i % 2 == 0 else (2 * n - 9 if n > 4 else 2 * n)
    return total % 10 == 0


def digits_of(text: str) -> str:
    return "".join(c for c in text if "0" <= c <= "9")


def is_card(text: str) -> bool:
    own = digits_of(text)
    return 12 <= len(own) <= 19 and luhn(own)


def is_ip(text: str) -> bool:
    return all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or "0") <= 255 for p in text.split("."))


def is_phone(text: str) -> bool:
    return 9 <= len(digits_of(text)) <= 15


def emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost, non-overlapping: from each @ back over its local part, but not over the match before."""
    free, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in _LOCAL:
            start -= 1
        found = _DOMAIN.match(text, at + 1) if start < at else None
        if found:
            yield start, found.end()
            free = found.end()
        at = text.find("@", max(at + 1, free))


def base_spans(text: str) -> list[tuple[str, int, int]]:
    out = [("email", s, e) for s, e in emails(text)] if "@" in text else []
    if "." in text:
        out += [("ip", m.start(), m.end()) for m in _IP.finditer(text) if is_ip(m[0])]
    out += [("card", m.start(), m.end()) for m in _CARD.finditer(text) if m.end() - m.start() >= 12 and is_card(m[0])]
    if "+" in text:
        out += [("phone", m.start(), m.end()) for m in _PHONE.finditer(text) if is_phone(m[0])]
    return out


# The field

LABELS = ("O", *(f"{p}-{k}" for k in KINDS for p in "BI"))
BUCKETS = 4096
_KEYWORDS = frozenset("phone tel call fax mobile mail email e-mail contact card visa account ip address host server version paid price year order no id at".split())


def shape(token: str, most: int = 24) -> str:
    """Letters as a or A, digits as 0, other characters themselves."""
    return "".join("0" if "0" <= c <= "9" else "A" if c.isupper() else "a" if c.isalpha() else c for c in token[:most])


def short_shape(s: str) -> str:
    return re.sub(r"(.)\1+", r"\1", s)


def _bucket(text: str) -> int:
    h = 2166136261
    for b in text.encode("utf-8", "surrogatepass"):
        h = (h ^ b) * 16777619 & 0xFFFFFFFF
    return h % BUCKETS


class Features:
    """Feature numbers of a token among its neighbours; those of a shape are kept for reuse."""

    N = 8

    def __init__(self) -> None:
        self.known: dict[str, int] = {}

    def number(self, text: str) -> int:
        if len(self.known) > 200_000:
            self.known.clear()
        if (n := self.known.get(text)) is None:
            n = self.known[text] = _bucket(text)
        return n

    def of(self, tokens: list[str]) -> np.ndarray:
        full = [shape(t.strip(".,;:!?\"'")) for t in tokens]
        brief = ["^", *map(short_shape, full), "$"]
        rows = []
        for i, t in enumerate(tokens):
            n_digits = min(20, sum(c == "0" for c in full[i]))
            word = t.lower().strip(".,;:!?()")
            before = tokens[i - 1].lower().strip(".,;:!?()") if i else ""
            rows.append([self.number(x) for x in (
                "bias", "s" + full[i], "b" + brief[i + 1], "p" + brief[i] + "|" + brief[i + 1], "n" + brief[i + 1] + "|" + brief[i + 2],
                f"d{n_digits}|{'@' in t}|{t[:1] == '+'}", "w" + (word if word in _KEYWORDS else "-"), "v" + (before if before in _KEYWORDS else "-") + "|" + brief[i + 1])])
        return np.array(rows, np.int64).reshape(len(tokens), self.N)


class Field:
    """A linear-chain conditional random field; weights of (feature, label) and (label, label)."""

    def __init__(self) -> None:
        self.emit, self.step = np.zeros((BUCKETS, len(LABELS))), np.zeros((len(LABELS), len(LABELS)))
        # an I may follow only a B or I of its kind
        self.barred = np.array([[b[0] == "I" and a[1:] != b[1:] for b in LABELS] for a in LABELS])
        self.first = np.array([-1e4 if b[0] == "I" else 0.0 for b in LABELS])

    def fit(self, table: list[tuple[list[str], list[str]]], rounds: int = 60, rate: float = 0.25, shrink: float = 1e-3) -> "Field":
        features, number = Features(), {b: i for i, b in enumerate(LABELS)}
        n, t = len(table), max(len(tokens) for tokens, _ in table)
        x, y, mask = np.zeros((n, t, Features.N), np.int64), np.zeros((n, t), np.int64), np.zeros((n, t), bool)
        for i, (tokens, labels) in enumerate(table):
            x[i, : len(tokens)], y[i, : len(tokens)], mask[i, : len(tokens)] = features.of(tokens), [number[b] for b in labels], True
        seen_emit, seen_step = np.full_like(self.emit, 1e-8), np.full_like(self.step, 1e-8)
        want_step = np.zeros_like(self.step)
        both = mask[:, 1:]
        np.add.at(want_step, (y[:, :-1][both], y[:, 1:][both]), 1)
        for _ in range(rounds):
            scores = self.emit[x].sum(2)
            marginal, pairs = self.marginals(scores, mask)
            delta = -marginal
            delta[np.arange(n)[:, None], np.arange(t), y] += 1
            delta[~mask] = 0
            g = np.zeros_like(self.emit)
            for f in range(Features.N):
                np.add.at(g, x[:, :, f].ravel(), delta.reshape(-1, len(LABELS)))
            g -= shrink * self.emit
            s = want_step - pairs - shrink * self.step
            seen_emit += g**2
            seen_step += s**2
            self.emit += rate * g / np.sqrt(seen_emit)
            self.step += rate * s / np.sqrt(seen_step)
        return self

    def marginals(self, scores: np.ndarray, mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Forward and backward sums: label marginals of each place and expected label pairs."""
        move = np.where(self.barred, -1e4, self.step)
        n, t, k = scores.shape
        ahead, back = np.zeros((n, t, k)), np.zeros((n, t, k))
        total = lambda a, axis: a.max(axis) + np.log(np.exp(a - a.max(axis, keepdims=True)).sum(axis))
        ahead[:, 0] = scores[:, 0] + self.first
        for i in range(1, t):
            ahead[:, i] = np.where(mask[:, i, None], total(ahead[:, i - 1, :, None] + move, 1) + scores[:, i], ahead[:, i - 1])
        for i in range(t - 2, -1, -1):
            back[:, i] = np.where(mask[:, i + 1, None], total(move + (scores[:, i + 1] + back[:, i + 1])[:, None, :], 2), 0)
        z = total(ahead[:, -1], 1)
        marginal = np.exp(ahead + back - z[:, None, None]) * mask[:, :, None]
        pairs = np.zeros((k, k))
        for i in range(1, t):
            p = np.exp(ahead[:, i - 1, :, None] + move + (scores[:, i] + back[:, i])[:, None, :] - z[:, None, None])
            pairs += p[mask[:, i]].sum(0)
        return marginal, pairs

    def decode(self, sequences: list[np.ndarray], cells: int = 1 << 18) -> list[np.ndarray]:
        """The best labels of each sequence of feature rows, by Viterbi over batches of similar lengths."""
        move = np.where(self.barred, -1e4, self.step)
        out: list[np.ndarray] = [np.zeros(0, np.int64)] * len(sequences)
        order, at = sorted((i for i in range(len(sequences)) if len(sequences[i])), key=lambda i: len(sequences[i])), 0
        while at < len(order):
            to = at + 1
            while to < len(order) and len(sequences[order[to]]) * (to + 1 - at) <= cells // len(LABELS):
                to += 1
            own = order[at:to]
            size = np.array([len(sequences[i]) for i in own])
            t = int(size.max())
            scores = np.zeros((len(own), t, len(LABELS)))
            for row, i in zip(scores, own, strict=True):
                row[: len(sequences[i])] = self.emit[sequences[i]].sum(1)
            best, from_ = scores[:, 0] + self.first, np.zeros(scores.shape, np.int8)
            for i in range(1, t):
                reach = best[:, :, None] + move
                from_[:, i] = reach.argmax(1)
                live = (i < size)[:, None]
                from_[:, i] = np.where(live, from_[:, i], np.arange(len(LABELS)))
                best = np.where(live, reach.max(1) + scores[:, i], best)
            label = best.argmax(1)
            path = np.zeros((len(own), t), np.int64)
            for i in range(t - 1, -1, -1):
                path[:, i] = label
                label = from_[np.arange(len(own)), i, label] if i else label
            for row, i in zip(path, own, strict=True):
                out[i] = row[: len(sequences[i])]
            at = to
        return out


def labelled_table(n: int = 240, seed: int = 5) -> list[tuple[list[str], list[str]]]:
    """A small table of sentences with labels for each token, made by rule: (tokens, labels)."""
    r = random.Random(seed)
    d = lambda k: "".join(r.choice("0123456789") for _ in range(k))
    w = lambda: "".join(r.choice(("an", "the", "or", "in", "li", "de", "mo", "ra", "é", "ß")) for _ in range(r.randint(1, 4)))

    def card() -> str:
        body = d(15)
        return next(body + c for c in "0123456789" if luhn(body + c))

    def four(c: str, sep: str) -> str:
        return sep.join(c[i : i + 4] for i in range(0, 16, 4))

    private = {
        "email": (lambda: f"{w()}.{d(2)}@{w()}{d(1)}.example.com", lambda: f"{w()} @ {w()}.example.org", lambda: f"{w()}@{w()} . com", lambda: f"{w()} (at) {w()}{d(1)}.com", lambda: f"{w()} (at) {w()}.com", lambda: f"{w()} [at] {w()}.org"),
        "ip": (lambda: ".".join(str(r.randint(0, 255)) for _ in range(4)), lambda: " . ".join(str(r.randint(0, 255)) for _ in range(4))),
        "card": (card, lambda: four(card(), " "), lambda: four(card(), "-"), lambda: four(card(), "."), lambda: four(card(), " - ")),
        "phone": (lambda: f"+{d(1)} ({d(3)}) {d(3)}-{d(4)}", lambda: f"({d(3)}) {d(3)}-{d(4)}", lambda: f"{d(3)}-{d(3)}-{d(4)}", lambda: f"+{d(2)} {d(3)} {d(7)}", lambda: f"00{d(2)} {d(3)} {d(6)}", lambda: f"{d(3)} {d(3)} {d(4)}"),
    }
    harmless = (lambda: d(r.randint(1, 6)), lambda: f"{d(1)}.{d(1)}", lambda: f"{d(2)}:{d(2)}", lambda: f"20{d(2)}-{d(2)}-{d(2)}", lambda: f"${d(3)}.{d(2)}", lambda: '"' + "".join(r.choice("0123456789abcdef") for _ in range(40)) + '"', lambda: f"v{d(1)}.{d(2)}.{d(1)}", lambda: f"{d(2)}%", lambda: f"@{w()}", lambda: f"{d(1)},{d(3)},{d(3)}", lambda: f"{d(4)} {d(2)} {d(2)}")
    out = []
    for i in range(n):
        tokens, labels = [], []
        for part in range(r.randint(1, 3)):
            for _ in range(r.randint(1, 4)):
                tokens.append(w() + r.choice(("", "", "", ",", ".")))
                labels.append("O")
            kind = KINDS[(i + part) % 4] if r.random() < 0.6 else None
            made = r.choice(private[kind] if kind else harmless)().split(" ")
            tokens += made
            labels += [f"{'I' if j else 'B'}-{kind}" if kind else "O" for j in range(len(made))]
        for _ in range(r.randint(0, 3)):
            tokens.append(w())
            labels.append("O")
        out.append((tokens, labels))
    return out


def regions(text: str) -> list[tuple[int, int]]:
    """Stretches of whole tokens around the digits, @, (at) and [at] of a text."""
    out: list[list[int]] = []
    for m in _TRIGGER.finditer(text):
        if out and m.start() - REACH <= out[-1][1]:
            out[-1][1] = m.end() + REACH
        else:
            out.append([m.start() - REACH, m.end() + REACH])
    done = []
    for s, e in out:
        s, e = max(0, s), min(len(text), e)
        while s and not text[s - 1].isspace():
            s -= 1
        while e < len(text) and not text[e].isspace():
            e += 1
        if done and s < done[-1][1]:
            done[-1] = (done[-1][0], e)
        else:
            done.append((s, e))
    return done


def valid(kind: str, text: str) -> bool:
    if kind == "email":
        return bool(re.search(r"@|(?i:[(\[]at[)\]])", text)) and "." in text
    if kind == "ip":
        parts = re.findall(r"[0-9]+", text)
        return len(parts) == 4 and not re.search(r"[^0-9.\s]", text) and is_ip(".".join(parts))
    if kind == "card":
        return is_card(text) and not re.search(r"[^0-9 .\-]", text)
    return is_phone(text) and not re.search(r"[^0-9 +().\-/]", text)


def all_spans(texts: list[str], field: Field, features: Features) -> list[list[tuple[str, int, int, bool]]]:
    """(kind, start, end, whether of the patterns) for each text, by start and kind."""
    out, where, sequences = [], [], []
    for i, text in enumerate(texts):
        out.append([(*s, True) for s in base_spans(text)])
        for s, e in regions(text):
            tokens = [(m.start(), m.end()) for m in _TOKEN.finditer(text, s, e)]
            where.append((i, tokens))
            sequences.append(features.of([text[a:b] for a, b in tokens]))
    for (i, tokens), labels in zip(where, field.decode(sequences), strict=True):
        at = 0
        while at < len(labels):
            if labels[at] % 2 == 0:  # O, or an I without its B, which is barred
                at += 1
                continue
            to = at + 1
            while to < len(labels) and labels[to] == labels[at] + 1:
                to += 1
            start, end = tokens[at][0], tokens[to - 1][1]
            text, kind = texts[i], KINDS[(labels[at] - 1) // 2]
            while start < end and not (text[start].isalnum() or text[start] in "+("):
                start += 1
            while end > start and not text[end - 1].isalnum():
                end -= 1
            if start < end and valid(kind, text[start:end]) and not any(s < end and start < e for _, s, e, _ in out[i]):
                out[i].append((kind, start, end, False))
            at = to
    rank = {k: j for j, k in enumerate(KINDS)}
    return [sorted(s, key=lambda x: (x[1], rank[x[0]])) for s in out]


def find(docs: DataFrame, keep: list[str] | None = None, field: Field | None = None, redact: bool = False) -> DataFrame:
    """Each document's row, its spans (kind, start, end, base) and, if asked for, its text with every span replaced by [KIND]."""
    field = field or Field().fit(labelled_table())
    frame = carried(docs, keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        span = pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("base", pa.bool_())])
        schema = pa.schema([("row", pa.null()), ("spans", pa.list_(span)), ("redacted", pa.string())])
        features = Features()
        for b in slices(batches):
            texts = b.column(1).to_pylist()
            found = all_spans(texts, field, features)
            shown = [masked(t, s) for t, s in zip(texts, found, strict=True)] if redact else [None] * len(texts)
            yield batch(schema, b.column(0), [[dict(zip(("kind", "start", "end", "base"), s, strict=True)) for s in f] for f in found], shown)

    out = frame.mapInArrow(run, with_row(frame, "spans array<struct<kind: string, start: long, end: long, base: boolean>>", "redacted string"))
    give_back()  # what the model and its pickled form took in the driver
    return out


def masked(text: str, spans: list[tuple[str, int, int, bool]]) -> str:
    out, at = [], 0
    for kind, start, end, _ in spans:
        if start >= at:
            out += [text[at:start], f"[{kind.upper()}]"]
        at = max(at, end)
    return "".join([*out, text[at:]])


def query(spark, sf_dir: str) -> DataFrame:
    out = find(spark.read.parquet(f"{sf_dir}/documents.parquet"), ["doc_id"])
    text = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    base = F.filter("spans", lambda s: s["base"])
    count = lambda k: F.size(F.filter("spans", lambda s: s["base"] & (s["kind"] == k))).cast("long").alias(f"n_{k}")
    added = F.size(F.filter("spans", lambda s: ~s["base"])).cast("long").alias("n_added")
    return out.select("row.doc_id", *[count(k) for k in KINDS], F.sha2(text(base), 256).alias("base_sha256"), text(F.col("spans")).alias("spans"), added)


def redact(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents with every span replaced by its kind; n_chars, if there is one, follows."""
    out = find(docs, redact=True)
    columns = [F.col("redacted").alias(c) if c == "text" else F.char_length("redacted").cast(docs.schema[c].dataType).alias(c) if c == "n_chars" else F.col(f"row.`{c}`") for c in docs.columns]
    return out.select(*columns)
