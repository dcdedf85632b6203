"""Licence scan: matching statistics of every text against a generalised suffix automaton of licence words.

The automaton holds all templates and base phrases; it has at most two states a template word, whatever the corpus.
Texts stream through it word by word: the state and the match length after each word are the matching statistics. Word pairs
that no template has end every match, so only runs of known pairs are walked. Base phrases are read off the states whose
strings end in them; other matches that cannot be extended and have min_words words or more are chained per
template in rising text and template order, and a chain that covers enough of its template is a span with that label.

Defined results: null text is empty: no words, no labels, score 0; repeated rows are scanned alike; extra columns are left alone.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pdftree.llm.license_texts import BASE_PHRASES, TEMPLATES
from pdftree.llm.wordhash import TO_WORDS

SCHEMA = (
    "doc_id bigint, n_words bigint, n_base bigint, first_word bigint, last_word bigint, base_labels string, labels string, score double, "
    "spans array<struct<label:string,start:bigint,stop:bigint,coverage:double>>"
)


def words_of(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(TO_WORDS).split() if text else []


class SuffixAutomaton:
    """Generalised suffix automaton over word ids; each state remembers one occurrence (template, end)."""

    def __init__(self):
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length, self.where = [-1], [0], [(-1, 0)]

    def _state(self, length: int, where: tuple[int, int], nxt: dict | None = None, link: int = -1) -> int:
        self.next.append(dict(nxt or {}))
        self.link.append(link)
        self.length.append(length)
        self.where.append(where)
        return len(self.next) - 1

    def _split(self, p: int, c: int, q: int) -> int:
        twin = self._state(self.length[p] + 1, self.where[q], self.next[q], self.link[q])
        while p != -1 and self.next[p].get(c) == q:
            self.next[p][c] = twin
            p = self.link[p]
        self.link[q] = twin
        return twin

    def add(self, ids: list[int], template: int) -> int:
        """Insert one string; the state of the whole of it."""
        last = 0
        for end, c in enumerate(ids, 1):
            q = self.next[last].get(c)
            if q is not None:
                last = q if self.length[q] == self.length[last] + 1 else self._split(last, c, q)
                continue
            new, p = self._state(self.length[last] + 1, (template, end)), last
            while p != -1 and c not in self.next[p]:
                self.next[p][c] = new
                p = self.link[p]
            if p == -1:
                self.link[new] = 0
            else:
                q = self.next[p][c]
                self.link[new] = q if self.length[q] == self.length[p] + 1 else self._split(p, c, q)
            last = new
        return last

    def step(self, state: int, matched: int, c: int) -> tuple[int, int]:
        while state and c not in self.next[state]:
            state = self.link[state]
            matched = self.length[state]
        q = self.next[state].get(c)
        return (q, matched + 1) if q is not None else (0, 0)


class Scanner:
    def __init__(self, min_words: int = 5, coverage: float = 0.6, gap: int = 8):
        self.min_words, self.coverage, self.gap = min_words, coverage, gap
        self.vocab: dict[bytes, int] = {}
        self.sam = SuffixAutomaton()
        encode = lambda t: [self.vocab.setdefault(w, len(self.vocab) + 1) for w in words_of(t)]
        self.templates = [(label, encode(text)) for label, text in TEMPLATES]
        phrases = [(label, encode(text)) for text, label in BASE_PHRASES.items()]
        for i, (_, ids) in enumerate(self.templates):
            self.sam.add(ids, i)
        for i, (_, ids) in enumerate(phrases):
            self.sam.add(ids, len(self.templates) + i)
        size = len(self.vocab) + 1
        self.pair = np.zeros((size, size), bool)
        for _, ids in self.templates + phrases:
            self.pair[ids[:-1], ids[1:]] = True
        # Where each template has each of its word pairs: the places at which a match may lie.
        self.starts: dict[tuple[int, int], list[tuple[int, int]]] = {}
        for i, (_, ids) in enumerate(self.templates):
            for at, key in enumerate(zip(ids, ids[1:], strict=False)):
                self.starts.setdefault(key, []).append((i, at))
        self.base: dict[int, list[tuple[str, int]]] = {}
        for label, ids in phrases:
            state, n = 0, 0
            for c in ids:
                state, n = self.sam.step(state, n, c)
            for v in range(1, len(self.sam.next)):
                up = v
                while up > 0 and up != state:
                    up = self.sam.link[up]
                if up == state:
                    self.base.setdefault(v, []).append((label, len(ids)))

    def scan(self, text: str | None) -> tuple:
        words = words_of(text)
        ids = np.fromiter(map(self.vocab.get, words, repeat(0)), np.int32, len(words))
        base, matches = [], []
        edges = np.flatnonzero(np.diff(np.concatenate(([0], self.pair[ids[:-1], ids[1:]], [0])).astype(np.int8))) if len(ids) > 1 else []
        for first, last in zip(edges[0::2], edges[1::2], strict=True):
            state, matched, run = 0, 0, ids[first : last + 1].tolist()
            for i, c in enumerate(run):
                before = matched
                state, matched = self.sam.step(state, matched, c)
                if before >= self.min_words and matched <= before:
                    matches.append((int(first) + i - before, before))
                for label, n in self.base.get(state, ()):
                    if matched >= n:
                        base.append((int(first) + i - n + 1, label))
            if matched >= self.min_words:
                matches.append((int(first) + len(run) - matched, matched))
        spans = self._chain(ids, matches) if matches else []
        own = sorted({label for _, label in base})
        good = [s for s in spans if s[3] >= self.coverage]
        places = [p for p, _ in base]
        return (
            len(words), len(base), min(places, default=None), max(places, default=None), ",".join(own),
            ",".join(sorted({*own, *(s[0] for s in good)})), 1.0 if base else max((s[3] for s in spans), default=0.0), good,
        )

    def _chain(self, ids: np.ndarray, matches: list[tuple[int, int]]) -> list[tuple[str, int, int, float]]:
        """Chains of matches, one text region and template each, with the share of the template they cover."""
        open_: dict[int, list] = {}
        done = []
        for start, n in sorted(matches):
            piece = ids[start : start + n].tolist()
            for template, at in self.starts.get((piece[0], piece[1]), ()):
                own = self.templates[template][1]
                if own[at : at + n] != piece:
                    continue
                chain = open_.get(template)
                if chain and start - chain[2] <= self.gap and at >= chain[3]:
                    skip = max(0, chain[2] - start)  # words that two matches share count once
                    chain[2], chain[3], chain[4] = start + n, at + n, chain[4] + n - skip
                else:
                    if chain:
                        done.append(chain)
                    open_[template] = [template, start, start + n, at + n, n]
        done += open_.values()
        return sorted((self.templates[t][0], s, e, min(1.0, c / len(self.templates[t][1]))) for t, s, e, _, c in done)


def _scan(min_words: int, coverage: float, gap: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = Scanner(min_words, coverage, gap)
        span = pa.list_(pa.struct([("label", pa.string()), ("start", pa.int64()), ("stop", pa.int64()), ("coverage", pa.float64())]))
        for batch in batches:
            cols = list(zip(*[scanner.scan(t.as_py()) for t in batch.column(1)], strict=True)) or [()] * 8
            kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.float64(), span]
            last = [[dict(zip(("label", "start", "stop", "coverage"), s, strict=True)) for s in spans] for spans in cols[7]]
            arrays = [pa.array(c, k) for c, k in zip([*cols[:7], last], kinds, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *arrays], names=["doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "spans"])

    return run


def scan_licenses(docs: DataFrame, min_words: int = 5, coverage: float = 0.6, gap: int = 8) -> DataFrame:
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    return rows.mapInArrow(_scan(min_words, coverage, gap), SCHEMA)


def license_query(docs: DataFrame) -> DataFrame:
    return scan_licenses(docs).drop("spans")
