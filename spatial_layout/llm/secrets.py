"""Secret scan by grammar inference: probabilistic automata over credential formats.

Base: patterns of three kinds. The method learns, from at most SAMPLE credentials that the base
labels (in hash order, distinct, of SYMBOLS symbols at most), a prefix tree for each kind and merges
states whose next-symbol and ending frequencies agree within a Hoeffding bound, recursively, into a
deterministic probabilistic automaton. Symbols are the classes of runs of letters and digits, the
separators themselves, and the characters of prefixes that many credentials of a kind share.

All other tokens of LEAST characters or more, and what base spans leave of a token, are scored: a
token is added as a span of the kind whose format it has, that is, whose automaton finds it as
likely for each symbol as all but a twentieth of the labelled credentials set aside from the fit,
if that automaton finds it ODDS times as likely as the automaton of ordinary tokens does.

Defined cases: null text is empty and has no spans; without labelled credentials no spans are added;
a null doc_id is kept; repeated rows return as often as they come; texts and tokens of any length
are scored whole; of kinds that fit a token equally the first in name stands; other columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections import deque

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, handed_out, sliced
from .spans import Span, digest_schema, digested, in_order

KINDS = ("assign", "access", "hex")
SAMPLE, ORDINARY = 400, 1500
ASSIGN = re.compile(r"""(?:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
WORDS = ("password", "passwd", "secret", "token", "api")
ACCESS = re.compile(r"AKIA[A-Z0-9]{14,}")
HEX = re.compile(r"[0-9a-f]{16,}")
#: Characters of a candidate, at least: the least that a base credential has.
LEAST = 12
TOKEN = re.compile(r"[A-Za-z0-9+/_.-]{12,}={0,2}")
RUN = re.compile(r"[A-Za-z0-9]+|[^A-Za-z0-9]")
#: Symbols of a run that stand for one character each; further ones stand for doublings of its length.
PLAIN = 64
#: Symbols of a learnt string, at most; longer ones aren't part of the sample.
SYMBOLS = 1024
#: Share of a kind's credentials that must begin alike for the characters of the prefix to be symbols.
SHARED = 0.2
ODDS = math.log(20)


def base_matches(text: str) -> list[tuple[Span, tuple[int, int]]]:
    """Base spans, and where the credential itself stands in each."""
    out = []
    low = text.lower()
    if any(w in low for w in WORDS):
        out += [(("assign", *m.span()), m.span(1)) for m in ASSIGN.finditer(text) if m.end(1) - m.start(1) >= 12]
    if "AKIA" in text:
        out += [(("access", *m.span()), m.span()) for m in ACCESS.finditer(text)]
    return out + [(("hex", *m.span()), m.span()) for m in HEX.finditer(text)]


def run_class(run: str) -> str:
    """d digits, a lower-case, A upper-case, w mixed letters; with digits h lower-case hexadecimal, l, U, m."""
    lower, upper, digit = (any(t(c) for c in run) for t in (str.islower, str.isupper, str.isdigit))
    if not digit:
        return "w" if lower and upper else "a" if lower else "A"
    if lower and upper:
        return "m"
    if upper:
        return "U"
    return "d" if not lower else "h" if not set(run) - set("0123456789abcdef") else "l"


def symbols(s: str, prefixes: tuple[str, ...] = ()) -> str:
    """A token as symbols: a known prefix as it is, then run classes and separators."""
    lead = next((p for p in prefixes if s.startswith(p)), "")
    out = ["".join("^" + c for c in lead)]
    for m in RUN.finditer(s, len(lead)):
        if m[0].isalnum():
            n = len(m[0])
            out.append(run_class(m[0]) * (n if n <= PLAIN else PLAIN + (n // PLAIN).bit_length()))
        else:
            out.append(m[0])
    return "".join(out)


def shared_prefixes(strings: list[str]) -> tuple[str, ...]:
    """Longest prefixes of two characters or more that a share of the strings begins with."""
    many, out = max(5, SHARED * len(strings)), []
    todo = [""]
    while todo:
        p = todo.pop()
        after: dict[str, int] = {}
        for s in strings:
            if s.startswith(p) and len(s) > len(p):
                after[s[len(p)]] = after.get(s[len(p)], 0) + 1
        longer = [p + c for c, n in after.items() if n >= many]
        todo += longer
        if not longer and len(p) >= 2:
            out.append(p)
    return tuple(sorted(out, key=lambda p: (-len(p), p)))


class Automaton:
    """Deterministic probabilistic automaton from sample strings by state merging."""

    def __init__(self, strings: list[str], alpha: float = 0.05):
        self.next: list[dict[str, int]] = [{}]
        self.seen: list[dict[str, int]] = [{}]  # how often each symbol left a state
        self.ends = [0]
        for s in strings:
            q = 0
            for c in s:
                self.seen[q][c] = self.seen[q].get(c, 0) + 1
                if c not in self.next[q]:
                    self.next[q][c] = len(self.next)
                    self.next.append({})
                    self.seen.append({})
                    self.ends.append(0)
                q = self.next[q][c]
            self.ends[q] += 1
        self.bound = math.sqrt(0.5 * math.log(2 / alpha))
        self.merge()
        self.alphabet = len({c for s in strings for c in s}) + 1

    def total(self, q: int) -> int:
        return self.ends[q] + sum(self.seen[q].values())

    def differs(self, a: int, n: int, b: int, m: int) -> bool:
        return abs(a / n - b / m) > self.bound * (1 / math.sqrt(n) + 1 / math.sqrt(m))

    def alike(self, a: int, b: int) -> bool:
        todo, done = [(a, b)], set()
        while todo:
            a, b = todo.pop()
            if a == b or (a, b) in done:
                continue
            done.add((a, b))
            n, m = self.total(a), self.total(b)
            if not n or not m:
                continue
            if self.differs(self.ends[a], n, self.ends[b], m):
                return False
            for c in {*self.seen[a], *self.seen[b]}:
                if self.differs(self.seen[a].get(c, 0), n, self.seen[b].get(c, 0), m):
                    return False
                if c in self.next[a] and c in self.next[b]:
                    todo.append((self.next[a][c], self.next[b][c]))
        return True

    def fold(self, red: int, blue: int) -> list[int]:
        """Add the tree below blue to red; returns the states that got a new transition."""
        todo, grown = [(red, blue)], []
        while todo:
            a, b = todo.pop()
            self.ends[a] += self.ends[b]
            for c, n in self.seen[b].items():
                self.seen[a][c] = self.seen[a].get(c, 0) + n
                if c in self.next[a]:
                    todo.append((self.next[a][c], self.next[b][c]))
                else:
                    self.next[a][c] = self.next[b][c]
                    grown.append(a)
        return grown

    def merge(self) -> None:
        """Settle the transitions of settled (red) states in turn: a target joins the first red state it agrees with, or is red itself."""
        red, place = [0], {0: 0}
        open_ = deque((0, c) for c in sorted(self.next[0]))
        while open_:
            p, c = open_.popleft()
            q = self.next[p][c]
            if q in place:
                continue
            into = next((r for r in red if self.alike(r, q)), None)
            if into is None:
                place[q] = len(red)
                red.append(q)
                open_.extend((q, s) for s in sorted(self.next[q]))
            else:
                self.next[p][c] = into
                # a red state that took over a branch has a transition to settle
                for r in dict.fromkeys(self.fold(into, q)):
                    if r in place:
                        open_.extend((r, s) for s in sorted(self.next[r]) if self.next[r][s] not in place)
        self.next = [{c: place[t] for c, t in self.next[q].items()} for q in red]
        self.seen, self.ends = [self.seen[q] for q in red], [self.ends[q] for q in red]

    def likelihood(self, s: str) -> float:
        """Natural log-likelihood of s, ending included, smoothed."""
        q, out, k = 0, 0.0, self.alphabet + 8
        for c in s:
            n = self.ends[q] + sum(self.seen[q].values())
            out += math.log((self.seen[q].get(c, 0) + 0.1) / (n + 0.1 * k))
            q = self.next[q].get(c, 0)
        n = self.ends[q] + sum(self.seen[q].values())
        return out + math.log((self.ends[q] + 0.1) / (n + 0.1 * k))


class Grammar:
    """Automata of the credential kinds and of ordinary tokens, and what a kind's credentials reach at least."""

    def __init__(self, labelled: dict[str, list[str]], ordinary: list[str]):
        labelled = {k: v for k, v in sorted(labelled.items()) if len(v) >= 5}
        self.prefixes = {k: shared_prefixes(v) for k, v in labelled.items()}
        self.kinds, self.least = {}, {}
        for k, v in labelled.items():
            read = [symbols(s, self.prefixes[k]) for s in v]
            aside = read[4::5]
            a = self.kinds[k] = Automaton([s for i, s in enumerate(read) if i % 5 != 4])
            each = sorted(a.likelihood(s) / (len(s) + 1) for s in aside)
            self.least[k] = each[len(each) // 20]
        self.plain = Automaton([symbols(s) for s in ordinary])
        self.known: dict[str, str] = {}

    def kind(self, token: str) -> str:
        """The kind whose format a token has, or an empty string."""
        if token in self.known:
            return self.known[token]
        usual, best = self.plain.likelihood(symbols(token)), (ODDS, "")
        for k, a in self.kinds.items():
            s = symbols(token, self.prefixes[k])
            value = a.likelihood(s)
            if value / (len(s) + 1) >= self.least[k] and value - usual > best[0]:
                best = value - usual, k
        if len(token) <= 64:
            if len(self.known) > 200_000:
                self.known.clear()
            self.known[token] = best[1]
        return best[1]

    def added(self, text: str, base: list[Span]) -> list[Span]:
        if not self.kinds:
            return []
        return [(k, a, b) for a, b in candidates(text, base) if (k := self.kind(text[a:b]))]


def candidates(text: str, base: list[Span]) -> list[tuple[int, int]]:
    """Tokens of LEAST characters or more outside base spans; full stops at their ends don't belong to them."""
    taken, out, i = sorted((a, b) for _, a, b in base), [], 0
    for m in TOKEN.finditer(text):
        at, end = m.span()
        while i < len(taken) and taken[i][1] <= at:
            i += 1
        parts, j = [], i
        while j < len(taken) and taken[j][0] < end:
            parts.append((at, taken[j][0]))
            at, j = max(at, taken[j][1]), j + 1
        for a, b in [*parts, (at, end)]:
            while a < b and text[b - 1] == ".":
                b -= 1
            while a < b and text[a] == ".":
                a += 1
            if b - a >= LEAST:
                out.append((a, b))
    return out


def fit(docs: DataFrame) -> Grammar:
    """A grammar from labelled credentials and ordinary tokens of the corpus, a bounded sample of each kind.

    The sample is bounded in number (SAMPLE a kind, ORDINARY) and in symbols (SYMBOLS a string); strings
    beyond are left out of the fit, not cut, and are scored like all others.
    """
    text = docs.select(F.col("text").cast("string").alias("text"))

    def labelled(batches):
        for batch in sliced(batches):
            out = set()
            for text in batch.column(0).to_pylist():
                base = base_matches(text or "")
                found = [(s[0], text[a:b]) for s, (a, b) in base]
                # an ordinary token in 64 by hash, the same ones at every place
                tokens = (text[a:b] for a, b in candidates(text or "", [s for s, _ in base]))
                found += [("", t) for t in tokens if xxhash.xxh3_64_intdigest(t) % 64 == 0]
                out |= {(k, t) for k, t in found if len(t) <= SYMBOLS or len(symbols(t)) <= SYMBOLS}
            kind, token = zip(*sorted(out), strict=True) if out else ((), ())
            yield pa.RecordBatch.from_arrays([pa.array(kind, pa.string()), pa.array(token, pa.string())], ["kind", "token"])

    got = cut(text.mapInArrow(labelled, "kind string, token string").distinct(), "credentials")
    rows = {k: got.where(F.col("kind") == k).orderBy(F.xxhash64("token"), "token").limit(SAMPLE if k else ORDINARY).toPandas().token.tolist() for k in (*KINDS, "")}
    ordinary = rows.pop("")
    return Grammar(rows, ordinary)


def find(text: str, grammar: Grammar) -> tuple[list[Span], list[Span]]:
    base = [s for s, _ in base_matches(text)]
    return base, grammar.added(text, base)


def secret_spans(docs: DataFrame, grammar: Grammar | None = None) -> DataFrame:
    """doc_id, counts of base spans, base_sha256, spans."""
    held = handed_out(docs.sparkSession, grammar or fit(docs))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))

    def run(batches):
        grammar = held()
        return digested(lambda text: find(text, grammar), KINDS, batches)

    return rows.mapInArrow(run, digest_schema(KINDS))


def covered(text: str, spans: list[Span], mark: str) -> str:
    """The text with spans replaced by a mark; overlapping spans count as one."""
    out, at, end = [], 0, -1
    for _, a, b in in_order(spans, KINDS):
        if a >= end:
            out += [text[at:a], mark]
        at = end = max(end, b)
    return "".join(out) + text[at:]


def redact(docs: DataFrame, grammar: Grammar | None = None, mark: str = "[SECRET]") -> DataFrame:
    """The rows of docs, each secret in text replaced by the mark."""
    held = handed_out(docs.sparkSession, grammar or fit(docs))
    at = docs.columns.index("text")

    def run(batches):
        grammar = held()
        for batch in sliced(batches):
            texts = batch.column(at).cast(pa.string()).to_pylist()
            new = []
            for t in texts:
                base, more = find(t or "", grammar)
                new.append(covered(t, [*base, *more], mark) if base or more else t)
            columns = list(batch.columns)
            columns[at] = pa.array(new, pa.string())
            yield pa.RecordBatch.from_arrays(columns, batch.schema.names)

    return docs.mapInArrow(run, docs.schema)
