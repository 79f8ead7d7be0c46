"""Personal data: fixed expressions, and a linear-chain conditional random field over word shapes.

The field reads regions: every digit or @ sign with the words near it, cut into runs of digits, letters and single
signs. Text farther than `reach` characters from any digit or @ sign is outside by definition. It is trained on a
small labelled table and decoded by Viterbi in numpy batches of padded regions. Its spans come beside the base ones,
under kinds of their own, where they don't overlap a base span of their kind.

Defined cases: a null text is an empty text and has no spans; repeated rows are scanned alike; an empty table
gives an empty result; other columns are ignored by `scan` and kept by `redact`.
"""

from __future__ import annotations

import functools
import hashlib
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KINDS = ("email", "ip", "card", "phone")
MODEL_KINDS = tuple(f"crf_{k}" for k in KINDS)
LABELS = ("O", *(f"{p}-{k}" for k in KINDS for p in "BI"))

DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# A start inside a run of digits succeeds only if the run's own start does, so runs are tried once, without backtracking.
IP = re.compile(r"(?<![0-9])[0-9]++\.([0-9]++)\.([0-9]++)\.([0-9]++)")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")


def luhn(digits: str) -> bool:
    total = 0
    for k, d in enumerate(reversed(digits)):
        v = int(d) * (1 + k % 2)
        total += v - 9 if v > 9 else v
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """Leftmost non-overlapping matches, found from the @ signs, so that long runs of letters are read once."""
    out, last, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in LOCAL_CHARS:
            start -= 1
        if start < at and (m := DOMAIN.match(text, at + 1)):
            out.append((start, m.end()))
            last = m.end()
        else:
            last = max(last, at + 1)
        at = text.find("@", last)
    return out


def base_spans(text: str) -> list[tuple[str, int, int]]:
    out = [("email", a, b) for a, b in emails(text)]
    short = lambda part: len(part.lstrip("0")) <= 3 and int(part[-4:]) <= 255
    out += [("ip", *m.span()) for m in IP.finditer(text) if all(map(short, m.group().split(".")))]
    for m in CARD.finditer(text):
        digits = m.group().replace(" ", "").replace("-", "")
        if 13 <= len(digits) <= 19 and luhn(digits):
            out.append(("card", *m.span()))
    if "+" in text:
        out += [("phone", *m.span()) for m in PHONE.finditer(text) if 9 <= sum(c.isdigit() and c.isascii() for c in m.group()) <= 15]
    return out


# --- the field

TOKENS = re.compile(r"[0-9]+|[^\W\d_]+|\S")
ACTIVE = re.compile(r"[0-9@]+")
CUES = {w: k for k, words in enumerate(("phone tel call fax mobile cell", "mail email contact write", "ip host server address", "card visa credit payment")) for w in words.split()}


def shape(token: str) -> str:
    if token[0].isdigit() and token.isascii():
        n = len(token)
        return f"d{n}" if n <= 4 else "d6" if n <= 6 else "d9" if n <= 9 else "d12" if n <= 12 else "d19" if n <= 19 else "dx"
    if token[0].isalpha():
        low = token.lower()
        return f"cue{CUES[low]}" if low in CUES else "dom" if low in ("com", "org", "net", "edu", "de", "fr", "es", "io") else "X" if token.isupper() else "Xx" if token[0].isupper() else "x" if len(token) <= 12 else "xlong"
    return token if token in "@.-+()/:_#$%,*=" else "sign"


def features(tokens: list[tuple[str, int, int]]) -> list[list[str]]:
    """For each token (text, start, end), its names of features."""
    shapes = [shape(t[0]) for t in tokens]
    gaps = [1, *(int(tokens[k][1] > tokens[k - 1][2]) for k in range(1, len(tokens))), 1]
    s = ["<<", "<", *shapes, ">", ">>"]
    out = []
    for k in range(len(tokens)):
        a, b, c, d, e = s[k : k + 5]
        g = f"{gaps[k]}{gaps[k + 1]}"
        cue = next((x for x in reversed(shapes[max(0, k - 6) : k]) if x.startswith("cue")), "")
        out.append([f"0{c}", f"1{c}{g}", f"2{b}|{c}|{gaps[k]}", f"3{c}|{d}|{gaps[k + 1]}", f"4{b}|{c}|{d}|{g}", f"5{a}|{b}|{c}", f"6{c}|{d}|{e}", f"7{c}|{cue}"])
    return out


@dataclass
class Field:
    index: dict[str, int]
    emit: np.ndarray  # (features + 1, labels); the last row is for unknown features and zero
    move: np.ndarray  # (labels, labels)
    begin: np.ndarray

    def emissions(self, rows: list[list[str]]) -> np.ndarray:
        unknown = len(self.index)
        ids = np.array([[self.index.get(f, unknown) for f in row] for row in rows], np.int64)
        return self.emit[ids].sum(1)

    def decode(self, regions: list[list[list[str]]]) -> list[np.ndarray]:
        """Best labels of each region: Viterbi over regions padded to equal length, in batches of like length."""
        out: list[np.ndarray] = [np.zeros(0, np.int64)] * len(regions)
        order = sorted(range(len(regions)), key=lambda k: len(regions[k]))
        for at in range(0, len(order), 256):
            part = [k for k in order[at : at + 256] if regions[k]]
            if not part:
                continue
            lengths = np.array([len(regions[k]) for k in part])
            flat = self.emissions([f for k in part for f in regions[k]])
            starts = np.cumsum(lengths) - lengths
            n, top = len(part), int(lengths.max())
            back = np.zeros((top, n, len(LABELS)), np.int8)
            best = self.begin + flat[starts]
            for t in range(1, top):
                live = lengths > t
                ways = best[:, :, None] + self.move[None]
                back[t] = ways.argmax(1)
                stepped = ways.max(1) + flat[np.minimum(starts + t, len(flat) - 1)]
                best = np.where(live[:, None], stepped, best)
            label = best.argmax(1)
            path = np.zeros((n, top), np.int64)
            for t in range(top - 1, -1, -1):
                inside = t < lengths
                path[:, t] = label
                if t:
                    label = np.where(inside, back[t, np.arange(n), label], label)
            for row, k in enumerate(part):
                out[k] = path[row, : lengths[row]]
        return out


def labelled_table() -> list[tuple[str, list[tuple[str, int, int]]]]:
    """The labelled sentences: patterns filled by a rule, with the spans of what was filled in. {} marks a datum."""
    frames = ["{}", "Tel {} now", "call {} or write", "mail {}, thanks", "the host {} is down", "reach me: {}.", "card {} expires", "thon {} ered the", "of.{} and", "({}) is", "on {}### the", "phone: {}; fax"]
    data = {
        "email": ["ann.lee@mail.example.com", "bob_9@site.org", "x.y-z@a-b.net", "that.92@mail2.example.com", "J.Doe@firm.de", "no-reply@news.example.fr", "k7@x.io", "sales+eu@shop.es"],
        "ip": ["10.0.0.1", "192.168.12.7", "8.196.197.208", "152.143.123.131", "70.23.22.57", "233.233.171.252", "127.0.0.1", "172.16.254.3"],
        "card": ["4785380592391139", "4111 1111 1111 1111", "5500-0000-0000-0004", "378282246310005", "6011 0009 9013 9424", "4012888888881881", "3530 1113 3330 0000", "5105-1051-0510-5100"],
        "phone": ["+1 (743) 555-3824", "+49 30 1234567", "(521) 555-6210", "743-555-3824", "+34 612 345 678", "555-1055", "+33.1.42.68.53.00", "+44 (0)20 7946 0958"],
    }
    nothing = ["in 1999 and 2004", "version 3.14 of", "at 12:30 on 2024-01-05", "for $ 19.99 each", "page 12, line 4", "[12] see 3", "1,000,000 rows", "chapter 7.2.1", "5 % of 20", "id 8812", "the 3 of 10", "@ the end", "a @ b", "2.0 license", "section 1-2", "no. 1234567", "2024/05/06", "0x1f and 42", "isbn 978 0 306", "10-12 people", "score 3-2", "room 101.", "v1.2.3", "3 + 4 = 7", "4.0.\nHere Here Here Here Here Here", "Thon Thon Thon Thon Thon 3 Thon Thon", "lorem ipsum dolor sit amet 7 elit sed do", "ED ED ED ED 12 ED ED ED!!", "thus, then, so, and 8, or, but, yet", "a%%% b%%% 4%%% the### of### on###", "ered | thon | 6 | nd | er | st", "x. y. 2. z. w. v."]
    out: list[tuple[str, list[tuple[str, int, int]]]] = []
    for kind, values in data.items():
        for k, frame in enumerate(frames):
            for value in (values[k % len(values)], values[(3 * k + 1) % len(values)]):
                at = frame.index("{}")
                out.append((frame.replace("{}", value), [(kind, at, at + len(value))]))
    for k, words in enumerate(nothing):
        out += [(words, []), (frames[k % len(frames)].replace("{}", words), [])]
    return out


def tokens_of(text: str, start: int = 0, end: int | None = None) -> list[tuple[str, int, int]]:
    return [(m.group(), m.start(), m.end()) for m in TOKENS.finditer(text, start, len(text) if end is None else end)]


def train(table, steps: int = 200, rate: float = 0.1, penalty: float = 0.002) -> Field:
    """Maximum likelihood with an L2 penalty by Adam over the whole table; (text, spans) rows."""
    rows, gold = [], []
    for text, spans in table:
        tokens = tokens_of(text)
        labels = ["O"] * len(tokens)
        for kind, a, b in spans:
            inside = [k for k, t in enumerate(tokens) if t[1] < b and t[2] > a]
            for k in inside:
                labels[k] = f"{'B' if k == inside[0] else 'I'}-{kind}"
        rows.append(features(tokens))
        gold.append([LABELS.index(x) for x in labels])
    index = {f: k for k, f in enumerate(sorted({f for r in rows for t in r for f in t}))}
    size, n, top = len(LABELS), len(rows), max(map(len, rows))
    width = len(rows[0][0])
    ids = np.full((n, top, width), len(index))
    y, mask = np.zeros((n, top), int), np.zeros((n, top), bool)
    for i, (r, g) in enumerate(zip(rows, gold)):
        ids[i, : len(r)] = [[index[f] for f in t] for t in r]
        y[i, : len(r)], mask[i, : len(r)] = g, True
    last = mask.sum(1) - 1
    who = np.arange(n)
    params = [np.zeros((len(index) + 1, size)), np.zeros((size, size)), np.zeros(size)]
    moments = [[np.zeros_like(p), np.zeros_like(p)] for p in params]
    lse = lambda x, axis: (m := x.max(axis, keepdims=True)).squeeze(axis) + np.log(np.exp(x - m).sum(axis))
    for step in range(1, steps + 1):
        emit, move, begin = params
        scores = emit[ids].sum(2)
        alpha, beta = np.zeros((n, top, size)), np.zeros((n, top, size))
        alpha[:, 0] = begin + scores[:, 0]
        for t in range(1, top):
            alpha[:, t] = np.where(mask[:, t, None], lse(alpha[:, t - 1, :, None] + move, 1) + scores[:, t], alpha[:, t - 1])
        for t in range(top - 2, -1, -1):
            beta[:, t] = np.where(mask[:, t + 1, None], lse(move + (scores[:, t + 1] + beta[:, t + 1])[:, None, :], 2), beta[:, t])
        z = lse(alpha[who, last], 1)
        node = np.exp(alpha + beta - z[:, None, None]) * mask[..., None]
        pair = np.zeros((size, size))
        for t in range(1, top):
            pair += (np.exp(alpha[:, t - 1, :, None] + move + (scores[:, t] + beta[:, t])[:, None, :] - z[:, None, None]) * mask[:, t, None, None]).sum(0)
        node[who[:, None], np.arange(top)[None], y] -= mask
        g_emit = np.zeros_like(emit)
        np.add.at(g_emit, ids.reshape(-1, width), node.reshape(-1, 1, size))
        g_emit[-1] = 0
        np.subtract.at(pair, (y[:, :-1][mask[:, 1:]], y[:, 1:][mask[:, 1:]]), 1)
        for p, m, g in zip(params, moments, (g_emit, pair, node[:, 0].sum(0)), strict=True):
            g = g / n + penalty * p
            m[0] = 0.9 * m[0] + 0.1 * g
            m[1] = 0.999 * m[1] + 0.001 * g * g
            p -= rate * (m[0] / (1 - 0.9**step)) / (np.sqrt(m[1] / (1 - 0.999**step)) + 1e-8)
    emit, move, begin = params
    # An I label continues its own kind only.
    for b, name in enumerate(LABELS):
        if name[0] == "I":
            begin[b] = -1e4
            for a, before in enumerate(LABELS):
                if before[1:] != name[1:]:
                    move[a, b] = -1e4
    return Field(index, emit, move, begin)


@functools.lru_cache(maxsize=1)
def default_field() -> Field:
    return train(labelled_table())


def _joined(a: str, b: str) -> bool:
    """Whether two neighbouring characters are in one token: a run of ASCII digits or one of letters."""
    return (a.isascii() and a.isdigit() and b.isascii() and b.isdigit()) or (a.isalnum() and not a.isdecimal() and b.isalnum() and not b.isdecimal())


def regions(text: str, reach: int = 40) -> list[list[tuple[str, int, int]]]:
    """Tokens of each stretch of text within `reach` characters of a digit or @ sign, widened to whole tokens."""
    out: list[list[int]] = []
    for m in ACTIVE.finditer(text):
        a, b = max(0, m.start() - reach), min(len(text), m.end() + reach)
        if not out or a > out[-1][1]:
            floor = out[-1][1] if out else 0
            while a > floor and _joined(text[a - 1], text[a]):
                a -= 1
            out.append([a, a])
        if b > out[-1][1]:
            while b < len(text) and _joined(text[b - 1], text[b]):
                b += 1
            out[-1][1] = b
    merged: list[list[int]] = []
    for a, b in out:
        if merged and a <= merged[-1][1]:
            merged[-1][1] = b
        else:
            merged.append([a, b])
    return [tokens_of(text, a, b) for a, b in merged]


def model_spans(field: Field, texts: list[str]) -> list[list[tuple[str, int, int]]]:
    owners, tokens = [], []
    for k, text in enumerate(texts):
        for r in regions(text):
            owners.append(k)
            tokens.append(r)
    out: list[list[tuple[str, int, int]]] = [[] for _ in texts]
    for k, region, path in zip(owners, tokens, field.decode([features(r) for r in tokens])):
        open_kind, start, end = None, 0, 0
        for (_, a, b), label in [*zip(region, (LABELS[x] for x in path)), (("", 0, 0), "O")]:
            if open_kind and label != f"I-{open_kind}":
                out[k].append((open_kind, start, end))
                open_kind = None
            if label[0] == "B":
                open_kind, start = label[2:], a
            end = b
    return out


def spans_of(field: Field, texts: list[str]) -> list[tuple[list, list]]:
    """(base spans, model spans) of each text, each by kind, then start."""
    out = []
    for text, more in zip(texts, model_spans(field, texts)):
        base = base_spans(text)
        more = [(f"crf_{k}", a, b) for k, a, b in more if not any(k == x and a < d and c < b for x, c, d in base)]
        out.append((sorted(base, key=lambda s: (KINDS.index(s[0]), s[1])), sorted(more, key=lambda s: (MODEL_KINDS.index(s[0]), s[1]))))
    return out


def _batches(field: Field | None, batches, column: int):
    field = field or default_field()
    for batch in batches:
        for at in range(0, batch.num_rows, 512):
            rows = batch.slice(at, 512)
            yield rows, spans_of(field, [t or "" for t in rows.column(column).to_pylist()])


def scan(docs: DataFrame, field: Field | None = None) -> DataFrame:
    """doc_id, spans array<struct<kind,start,end>> (base kinds first), one row per row of docs. Offsets are code points."""

    def run(batches):
        for rows, found in _batches(field, batches, 1):
            spans = [[{"kind": k, "start": a, "end": b} for k, a, b in [*base, *more]] for base, more in found]
            yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(spans, pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())])))], ["doc_id", "spans"])

    return docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, docs.select("doc_id").schema.add("spans", "array<struct<kind:string,start:long,end:long>>"))


def joined(spans) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def digest(docs: DataFrame, field: Field | None = None) -> DataFrame:
    def run(batches):
        for rows, found in _batches(field, batches, 1):
            counts = [pa.array([sum(s[0] == k for s in base) for base, _ in found], pa.int64()) for k in KINDS]
            sha = pa.array([hashlib.sha256(joined(base).encode()).hexdigest() for base, _ in found])
            every = pa.array([joined([*base, *more]) for base, more in found])
            yield pa.RecordBatch.from_arrays([rows.column(0), *counts, sha, every], ["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans"])

    schema = docs.select("doc_id").schema
    for k in KINDS:
        schema = schema.add(f"n_{k}", "long")
    return docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, schema.add("base_sha256", "string").add("spans", "string"))


def redact(docs: DataFrame, field: Field | None = None) -> DataFrame:
    """docs, all columns, with each span of text replaced by its kind in angle brackets (overlapping spans by the first); n_chars follows."""
    columns = docs.columns
    at = columns.index("text")

    def clean(text: str, spans) -> str:
        out, last = [], 0
        for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
            if a >= last:
                out += [text[last:a], f"<{kind.removeprefix('crf_')}>"]
            last = max(last, b)
        return "".join([*out, text[last:]])

    def run(batches):
        for rows, found in _batches(field, batches, at):
            texts = [t if t is None or not (base or more) else clean(t, [*base, *more]) for t, (base, more) in zip(rows.column(at).to_pylist(), found)]
            arrays = list(rows.columns)
            arrays[at] = pa.array(texts, pa.string())
            if "n_chars" in columns:
                k = columns.index("n_chars")
                arrays[k] = pa.array([n if t is None else len(t) for t, n in zip(texts, rows.column(k).to_pylist())], rows.column(k).type)
            yield pa.RecordBatch.from_arrays(arrays, columns)

    return docs.mapInArrow(run, docs.schema)
