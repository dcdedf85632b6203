"""Personal data spans by fixed patterns plus a semi-Markov conditional random field.

The fixed patterns give base spans, which always stay. The field adds others: it looks at runs of characters with digits or at
signs, scores whole candidate segments (of bounded length) by features of the span and its surroundings, and finds the best
set of segments with their kinds by dynamic programming. It is trained with numpy by conditional likelihood on
a bounded sample of runs labelled with base spans, and on rewritten copies of these (telephone numbers without a country code, in
four ways of writing; spelled-out at signs and dots; cards written with dots), so that it knows forms the patterns miss. Runs without
spans and copies with a digit changed so that a card fails its check, or one taken away, show it what is none.

Defined results: null text is empty: no spans; repeated rows are scanned alike; extra columns are left alone.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KINDS = ("email", "ip", "card", "phone")
SCHEMA = "doc_id bigint, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base_sha256 string, spans string, n_added bigint"
#: Character classes of the base patterns. Possessive runs keep them linear in the text.
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+")
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++)(?:\.[0-9]++)(?:\.[0-9]++)")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
DIGIT = re.compile(r"[0-9]")
NOT_DIGIT = re.compile(r"[^0-9]+")
SPELLED_AT = re.compile(r"[\[(]at[\])]", re.I)
SPELLED_DOT = re.compile(r" ?[\[(]dot[\])] ?", re.I)
SPACED_CARD = re.compile(r"[0-9]{4}(?:\.[0-9]{2,7}){2,4}")
TRIGGER = re.compile(r"[0-9@]|[\[(][aA][tT][\])]")
SPACE = re.compile(r"\s")
TOKEN = re.compile(r"[0-9]{1,19}|[^\W\d_]{1,40}|\s+|.", re.S)


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(map(int, reversed(digits))):
        d = d * 2 if i % 2 else d
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """Leftmost matches of local part, at sign and dotted domain, found from the at signs."""
    out, floor, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > floor and text[start - 1] in LOCAL:
            start -= 1
        m = DOMAIN.match(text, at + 1) if start < at else None
        if m:
            out.append((start, m.end()))
        floor = m.end() if m else at + 1
        at = text.find("@", floor)
    return out


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind number, end), sorted."""
    out = [(s, 0, e) for s, e in emails(text)] if "@" in text else []
    if DIGIT.search(text):
        out += [(m.start(), 1, m.end()) for m in IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m[0].split("."))]
        for m in CARD.finditer(text):
            d = NOT_DIGIT.sub("", m[0])
            if 14 <= len(d) <= 19 and luhn(d):
                out.append((m.start(), 2, m.end()))
        if "+" in text:
            out += [(m.start(), 3, m.end()) for m in PHONE.finditer(text) if 10 <= len(NOT_DIGIT.sub("", m[0])) <= 15]
    return sorted(out)


def runs(text: str) -> Iterator[tuple[int, int]]:
    """Whole stretches around digits and at signs: chunks without white space that have one, single spaces between, and one chunk on either side."""
    at = 0
    while m := TRIGGER.search(text, at):
        start = _chunk_start(text, m.start(), at)
        if start > at and text[start - 1] == " ":
            start = _chunk_start(text, start - 1, at) if not text[start - 2 : start - 1].isspace() else start
        end = _chunk_end(text, m.end())
        while text[end : end + 1] == " ":
            nxt = _chunk_end(text, end + 1)
            after = _chunk_end(text, nxt + 1) if text[nxt : nxt + 1] == " " else nxt
            if nxt == end + 1:
                break
            if TRIGGER.search(text, end + 1, nxt):
                end = nxt
            elif TRIGGER.search(text, nxt, after):
                end = after
            else:
                end = nxt
                break
        yield start, end
        at = end


def _chunk_start(text: str, at: int, floor: int) -> int:
    while at > floor and not text[at - 1].isspace():
        at -= 1
    return at


def _chunk_end(text: str, at: int) -> int:
    m = SPACE.search(text, at)
    return m.start() if m else len(text)


MAX_TOKENS = 20
N_FEATURES = 44
#: Tokens whose segments are scored at once: bounds memory, not runs.
BLOCK = 1000


def tokens_of(text: str, start: int, end: int) -> list[tuple[int, int]]:
    return [(m.start(), m.end()) for m in TOKEN.finditer(text, start, end)]


def candidates(text: str, tokens: list[tuple[int, int]], first: int, past: int) -> list[tuple[int, int]]:
    """Segments that begin at tokens first to past - 1, as token index pairs (first, past last); they may end later."""
    found = []
    for i in range(first, past):
        s, _ = tokens[i]
        if not (text[s].isalnum() or text[s] in "+("):
            continue
        digits, marks = 0, False
        for j in range(i, min(i + MAX_TOKENS, len(tokens))):
            s, e = tokens[j]
            piece = text[s:e]
            if "\n" in piece:
                break
            if piece[0] in "0123456789":
                digits += len(piece)
            marks = marks or piece == "@" or (piece.lower() == "at" and j > 0 and text[s - 1] in "[(")
            if (marks or digits >= 4) and text[e - 1].isalnum():
                found.append((i, j + 1))
    return found


def _kind_of(ch: str) -> int:
    return 0 if not ch or ch.isspace() else 1 if ch.isdigit() else 2 if ch.isalpha() else 3 if ch in "+-(@_" else 4


def features(text: str, s: int, e: int) -> list[int]:
    """Indexes of the features of one span."""
    piece = text[s:e]
    digits = NOT_DIGIT.sub("", piece)
    n = len(digits)
    letters = sum(c.isalpha() for c in piece)
    out = [0]
    if "@" not in piece and not SPELLED_AT.search(piece):  # how many digits there are says nothing about an address
        out.append(1 + sum(n >= b for b in (1, 4, 7, 9, 10, 11, 14, 16, 17, 20)))
        out.append(12 + (0 if piece[0] == "+" else 1 if piece[0] == "(" else 2 if piece[0].isdigit() else 3))
    out.append(16 + _kind_of(text[s - 1 : s]))
    out.append(21 + _kind_of(text[e : e + 1]))
    if "@" in piece:
        local, _, domain = piece.partition("@")
        out.append(26 if piece.count("@") == 1 and local and set(local) <= LOCAL and DOMAIN.fullmatch(domain) else 27)
    elif SPELLED_AT.search(piece):
        local, domain = SPELLED_AT.split(piece, 1)
        domain = SPELLED_DOT.sub(".", domain.strip())
        out.append(28 if local.strip() and set(local.strip()) <= LOCAL and DOMAIN.fullmatch(domain) else 29)
    if not letters and IP.fullmatch(piece):
        out.append(30 if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in piece.split(".")) else 31)
    if not letters and CARD.fullmatch(piece):
        out.append(32 if 14 <= n <= 19 and luhn(digits) else 33)
    if not letters and PHONE.fullmatch(piece):
        out.append(34)
    if letters and "@" not in piece and not SPELLED_AT.search(piece):
        out.append(35)
    if re.fullmatch(r"\([0-9]{3}\) ?[0-9]{3}-[0-9]{4}", piece):
        out.append(36)
    elif re.fullmatch(r"[0-9]{3}-[0-9]{3}-[0-9]{4}", piece):
        out.append(37)
    elif re.fullmatch(r"[0-9]{3}([. ])[0-9]{3}\1[0-9]{4}", piece):
        out.append(40)
    if SPACED_CARD.fullmatch(piece):
        out.append(41 if 14 <= n <= 19 and luhn(digits) else 42)
    if "@" not in piece and not n and not SPELLED_AT.search(piece):
        out.append(43)
    if " " in piece and n and not letters:
        out.append(38)
    if piece.count(".") >= 3 and n and not letters:
        out.append(39)
    return out


class SegmentField:
    """Weights of span features for each kind; spans outside any entity score 0."""

    def __init__(self, weights: np.ndarray | None = None):
        self.weights = np.zeros((len(KINDS), N_FEATURES)) if weights is None else weights

    @staticmethod
    def scored(text: str, tokens: list[tuple[int, int]], cand: list[tuple[int, int]]) -> np.ndarray:
        x = np.zeros((len(cand), N_FEATURES), np.float32)
        for r, (i, j) in enumerate(cand):
            x[r, features(text, tokens[i][0], tokens[j - 1][1])] = 1
        return x

    @staticmethod
    def run_of(text: str, start: int, end: int) -> tuple:
        tokens = tokens_of(text, start, end)
        cand = candidates(text, tokens, 0, len(tokens))
        return tokens, cand, SegmentField.scored(text, tokens, cand)

    def best(self, text: str, start: int, end: int) -> list[tuple[int, int, int]]:
        """(start, kind, end) of the best labelled segmentation; segments may cross blocks."""
        tokens = tokens_of(text, start, end)
        ending: dict[int, list[tuple[int, int, float]]] = {}
        value, back = [0.0] * (len(tokens) + 1), [None] * (len(tokens) + 1)
        for first in range(0, len(tokens), BLOCK):
            past = min(first + BLOCK, len(tokens))
            cand = candidates(text, tokens, first, past)
            if cand:
                s = self.scored(text, tokens, cand) @ self.weights.T
                kind, top = s.argmax(1), s.max(1)
                for r in np.flatnonzero(top > 0):
                    ending.setdefault(cand[r][1], []).append((cand[r][0], int(kind[r]), float(top[r])))
            for j in range(first + 1, past + 1):
                value[j] = value[j - 1]
                for i, k, gain in ending.pop(j, ()):
                    v = value[i] + gain
                    if v > value[j]:
                        value[j], back[j] = v, (i, k)
        out, j = [], len(tokens)
        while j > 0:
            if back[j] is None:
                j -= 1
            else:
                i, k = back[j]
                out.append((tokens[i][0], k, tokens[j - 1][1]))
                j = i
        return out[::-1]

    def fit(self, examples: list[tuple[str, list[tuple[int, int, int]]]], steps: int = 80, rate: float = 0.2, decay: float = 2e-3) -> SegmentField:
        """Conditional likelihood by forward-backward over segments; Adam on the whole sample."""
        data = []
        for text, spans in examples:
            tokens, cand, x = self.run_of(text, 0, len(text))
            place = {(tokens[i][0], tokens[j - 1][1]): r for r, (i, j) in enumerate(cand)}
            gold = [(place[s, e], k) for s, k, e in spans if (s, e) in place]
            if cand and len(gold) == len(spans):
                data.append((len(tokens), np.array(cand), x, gold))
        if not data:
            return self
        w, m, v = self.weights, np.zeros_like(self.weights), np.zeros_like(self.weights)
        for t in range(1, steps + 1):
            g = decay * w * len(data)
            for n, cand, x, gold in data:
                s = x @ w.T
                z = np.logaddexp.reduce(s, axis=1)
                alpha, beta = np.zeros(n + 1), np.zeros(n + 1)
                order = np.argsort(cand[:, 1], kind="stable")
                by_end = np.searchsorted(cand[order, 1], np.arange(n + 2))
                for j in range(1, n + 1):
                    r = order[by_end[j] : by_end[j + 1]]
                    alpha[j] = np.logaddexp.reduce(np.append(alpha[cand[r, 0]] + z[r], alpha[j - 1])) if len(r) else alpha[j - 1]
                by_start = np.searchsorted(cand[:, 0], np.arange(n + 2))
                for i in range(n - 1, -1, -1):
                    r = slice(by_start[i], by_start[i + 1])
                    beta[i] = np.logaddexp.reduce(np.append(beta[cand[r, 1]] + z[r], beta[i + 1])) if r.stop > r.start else beta[i + 1]
                p = np.exp(alpha[cand[:, 0]] + beta[cand[:, 1]] - alpha[n])[:, None] * np.exp(s)
                for r, k in gold:
                    p[r, k] -= 1
                g += p.T @ x
            g /= len(data)
            m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
            w = w - rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        return SegmentField(w)


def rewritten(text: str, spans: list[tuple[int, int, int]]) -> list[tuple[str, list[tuple[int, int, int]]]]:
    """Copies of a run with one span in a form that the patterns miss, or spoilt so that it is none."""
    out = []
    if len(spans) == 1:
        s, k, e = spans[0]
        piece = text[s:e]
        d = NOT_DIGIT.sub("", piece)
        forms, spoilt = [], []
        if k == 3 and len(d) >= 10:
            d = d[-10:]
            forms = [f"({d[:3]}) {d[3:6]}-{d[6:]}", f"{d[:3]}-{d[3:6]}-{d[6:]}", f"{d[:3]}.{d[3:6]}.{d[6:]}", f"{d[:3]} {d[3:6]} {d[6:]}"]
            spoilt = [f"{d[:3]}-{d[3:5]}-{d[6:]}", f"{d[:3]}.{d[3:6]}.{d[6:9]}", d]
        elif k == 0:
            spelled = piece.replace("@", " [at] ")
            forms = [spelled, piece.replace("@", "(at)"), piece.replace("@", " (at) "), spelled.replace(".", " [dot] ") if "." not in piece.split("@")[0] else spelled]
            spoilt = [piece.replace("@", " at "), spelled.split("]")[0] + "]"]
        elif k == 2:
            forms = [".".join(d[i : i + 4] for i in range(0, len(d), 4))]
            wrong = d[:-1] + str((int(d[-1]) + 1) % 10)
            spoilt = [".".join(wrong[i : i + 4] for i in range(0, len(d), 4)), wrong]
        out += [(text[:s] + f + text[e:], [(s, k, s + len(f))]) for f in forms]
        out += [(text[:s] + f + text[e:], []) for f in spoilt]
    return out


def _sample_runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        found = []
        for value in batch.column(0):
            text = value.as_py() or ""
            base = base_spans(text)
            for s, e in runs(text):
                if e - s <= 120:
                    lo, hi = max(0, s - 1), min(len(text), e + 1)
                    inside = [(a - lo, k, b - lo) for a, k, b in base if a >= s and b <= e]
                    found.append((text[lo:hi], [v for x in inside for v in x]))
        texts, spans = zip(*found, strict=True) if found else ((), ())
        yield pa.RecordBatch.from_arrays([pa.array(texts, pa.string()), pa.array(spans, pa.list_(pa.int32()))], names=["run", "spans"])


def fit(docs: DataFrame, max_documents: int = 20_000, max_runs: int = 600) -> SegmentField:
    """Train on at most max_runs runs of at most about max_documents documents, drawn by a hash of their text."""
    share = int((1 << 30) * min(1.0, max_documents / max(docs.count(), 1)))
    drawn = docs.select("text").filter(F.pmod(F.xxhash64("text"), F.lit(1 << 30)) < share).mapInArrow(_sample_runs, "run string, spans array<int>")
    rows = drawn.distinct().orderBy(F.xxhash64("run"), "run").limit(max_runs).collect()
    examples = []
    for r in rows:
        spans = sorted(zip(r.spans[0::3], r.spans[1::3], r.spans[2::3], strict=True))
        if all(a[2] <= b[0] for a, b in zip(spans, spans[1:], strict=False)):
            examples.append((r.run, spans))
            examples += rewritten(r.run, spans)
    return SegmentField().fit(examples)


def _tag(weights: np.ndarray):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        field = SegmentField(weights)
        say = lambda spans: ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in sorted(spans))
        nothing = hashlib.sha256(b"").hexdigest()
        for batch in batches:
            out = []
            for value in batch.column(1):
                text = value.as_py() or ""
                if not TRIGGER.search(text):
                    out.append((0, 0, 0, 0, nothing, "", 0))
                    continue
                base = base_spans(text)
                added = [x for s, e in runs(text) for x in field.best(text, s, e) if not any(x[0] < b[2] and b[0] < x[2] for b in base)]
                n = [sum(k == i for _, k, _ in base) for i in range(len(KINDS))]
                out.append((*n, hashlib.sha256(say(base).encode()).hexdigest(), say(base + added), len(added)))
            cols = list(zip(*out, strict=True)) or [()] * 7
            kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.int64()]
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, k) for c, k in zip(cols, kinds, strict=True)]], names=[c.split()[0] for c in SCHEMA.split(", ")])

    return run


def find_personal_data(docs: DataFrame, field: SegmentField | None = None) -> DataFrame:
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    return rows.mapInArrow(_tag((field or fit(rows)).weights), SCHEMA)
