"""Personal data with a skip-chain conditional random field.

Base: patterns of four kinds. The field adds mentions that the patterns miss: its nodes are base
spans (their labels are given) and candidates of every document: numbers, disguised addresses, and
handles of addresses. Neighbouring nodes form a chain; nodes whose digits or handle repeat, or end
alike, share skip potentials however far apart they stand. Weights of nodes, chain and skip edges
are fitted together by pseudo-likelihood on at most SAMPLE documents in hash order and NODES nodes of
each: base spans as they are and rewritten without the mark that the pattern asks for, alone and
tied to themselves; candidates that neither repeat a base span nor look like a rewritten one count as
no mention. Loopy message passing
gives beliefs; a candidate whose belief in a kind is SURE is added. Texts are processed whole.

Defined cases: null text is empty and has no spans; a null doc_id is kept; repeated rows return
as often as they come; texts of any length are searched whole; without base spans to learn from
nothing is added; other columns are ignored.
"""

from __future__ import annotations

import re
from collections import defaultdict

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import handed_out, sliced
from .spans import Span, digest_schema, digested

KINDS = ("email", "ip", "card", "phone")
SAMPLE = 4000
SURE = 0.9
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]+){3}")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
NUMBER = re.compile(r"(?<![A-Za-z0-9])\(?[0-9][0-9().\-/\x20]{5,}[0-9](?![A-Za-z0-9])")
HANDLE = re.compile(r"[A-Za-z0-9._%+-]{4,}")
#: Addresses with at and dot in brackets or as words; a plain full stop counts after a bracket only.
AT = r"(?:\s?[(\[]at[)\]]\s?|\sat\s)"
DISGUISED = re.compile(r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++(?:\s?[(\[]at[)\]]\s?[A-Za-z0-9-]+(?:(?:\.|\s?[(\[]dot[)\]]\s?|\sdot\s)[A-Za-z0-9-]+)+|\sat\s[A-Za-z0-9-]+(?:(?:\s?[(\[]dot[)\]]\s?|\sdot\s)[A-Za-z0-9-]+)+)", re.I)
#: Nodes of a document that the fit takes, at most.
NODES = 64


def digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def luhn(number: str) -> bool:
    total = sum(int(c) for c in number[-1::-2]) + sum((0, 2, 4, 6, 8, 1, 3, 5, 7, 9)[int(c)] for c in number[-2::-2])
    return total % 10 == 0


def base_spans(text: str) -> list[Span]:
    """Leftmost non-overlapping matches of each kind; matches that fail a test are dropped."""
    out, end, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > end and text[start - 1] in LOCAL:
            start -= 1
        if start < at and (m := DOMAIN.match(text, at + 1)):
            out.append(("email", start, m.end()))
            end = m.end()
        at = text.find("@", max(end, at + 1))
    out += [("ip", *m.span()) for m in IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m[0].split("."))]
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 12 and 12 <= len(number := digits(m[0])) <= 19 and luhn(number):
            out.append(("card", *m.span()))
    if "+" in text:
        out += [("phone", *m.span()) for m in PHONE.finditer(text) if 9 <= len(digits(m[0])) <= 15]
    return out


def candidates(text: str, base: list[Span]) -> list[tuple[int, int]]:
    """Numbers, and repeats of the handles of base addresses, that overlap no base span."""
    taken = sorted((a, b) for _, a, b in base)
    handles = {text[a:b].split("@")[0].lower().strip(".") for k, a, b in base if k == "email"}
    handles = {h for h in handles if len(h) >= 4 and any(not c.isalpha() for c in h)}
    found = []
    for m in NUMBER.finditer(text):
        if (n := len(digits(m[0]))) > 19:  # numbers side by side
            found += [(m.start() + p.start(), m.start() + p.end()) for p in re.finditer(r"[^\x20]+", m[0]) if len(digits(p[0])) >= 7]
        elif n >= 7:
            found.append(m.span())
    low = text.lower()
    if "(at)" in low or "[at]" in low or " at " in low and "dot" in low:
        found += [m.span() for m in DISGUISED.finditer(text)]
    if handles:
        for m in HANDLE.finditer(text):
            s = m[0].strip(".")
            if s.lower() in handles:
                a = m.start() + m[0].index(s)
                found.append((a, a + len(s)))
    out, i = [], 0
    for a, b in sorted(set(found)):
        while i < len(taken) and taken[i][1] <= a:
            i += 1
        if (i == len(taken) or taken[i][0] >= b) and (not out or out[-1][1] <= a):
            out.append((a, b))
    return out


def keys(text: str) -> list[str]:
    """What a mention is repeated by: its digits, their last ten, or its handle."""
    if "@" in text or any(c.isalpha() for c in text):
        return ["h" + re.split(AT + "|@", text, maxsplit=1, flags=re.I)[0].lower().strip(".")]
    number = digits(text)
    return ["d" + number, *(["e" + number[-10:]] if len(number) >= 10 else [])]


SHAPES, CUES = 32, (("mail",), ("ip", "host"), ("card", "visa", "pay"), ("phone", "call", "tel"))
WIDTH = 14 + len(CUES) + SHAPES
LABELS = len(KINDS) + 1


def node_features(s: str, before: str) -> np.ndarray:
    """Of a mention and what stands before it: marks, numbers of digits, checks, cue words, its form."""
    number, letters = digits(s), any(c.isalpha() for c in s)
    n, before = len(number), before.lower()
    groups = [g for g in re.split("[^0-9]+", s) if g]
    out = np.zeros(WIDTH)
    out[:14] = [1, "@" in s, letters, DISGUISED.fullmatch(s) is not None, s.startswith("+"), "(" in s, n < 7, 7 <= n <= 11, 12 <= n <= 19, n > 19, " " in s or "-" in s, "." in s or "/" in s, 12 <= n <= 19 and not letters and luhn(number), len(groups) == 4 and s.count(".") == 3 and not letters and all(len(g) <= 3 and int(g) <= 255 for g in groups)]
    out[14 : 14 + len(CUES)] = [any(w in before for w in words) for words in CUES]
    # the groups of a number, the last label of an address
    shape = re.split("[^A-Za-z0-9]", s)[-1].lower() if letters else re.sub("[0-9]+", lambda m: chr(64 + min(len(m[0]), 26)), s)
    out[14 + len(CUES) + xxhash.xxh3_64_intdigest(shape) % SHAPES] = 1
    return out


def rewritten(kind: str, s: str) -> list[str]:
    """A base mention without the mark that its pattern asks for, as people write it."""
    if kind == "email":
        return [s.replace("@", " (at) ", 1), s.replace("@", " at ", 1).replace(".", " dot ")]
    if kind == "phone":
        short = s[1:].lstrip("0123456789").strip(" .-")
        return [s[1:], *([short] if len(digits(short)) >= 7 else [])]
    number = digits(s)
    if kind == "card":
        return [number, ".".join(number[i : i + 4] for i in range(0, len(number), 4)), "/".join(number[i : i + 4] for i in range(0, len(number), 4))]
    return [s.replace(".", " . ")]


def neighbours(nodes: list[tuple[int, int]], texts: list[str], given: list[int]) -> tuple[list[tuple[int, int]], list[tuple[int, int]]]:
    """Skip edges between mentions that repeat, and chain edges between other neighbours.

    Each mention is tied to the next one of its group and to a given one: linear in the group.
    """
    groups, skips = defaultdict(list), set()
    for i, s in enumerate(texts):
        for k in keys(s):
            groups[k].append(i)
    for group in groups.values():
        fixed = next((i for i in group if given[i] > 0), group[0])
        skips |= {(min(i, j), max(i, j)) for i, j in zip(group, group[1:], strict=False)} | {(min(i, fixed), max(i, fixed)) for i in group if i != fixed}
    return sorted(skips), [(i, i + 1) for i in range(len(nodes) - 1) if nodes[i + 1][0] - nodes[i][1] < 80 and (i, i + 1) not in skips]


def fit_weights(x: np.ndarray, y: np.ndarray, times: np.ndarray, rounds: int = 400) -> np.ndarray:
    """Weights of a multinomial logistic model by accelerated gradient steps; with neighbours' labels among x it is pseudo-likelihood."""
    w = v = np.zeros((x.shape[1], LABELS))
    target, share = np.eye(LABELS)[y], times / times.sum()
    step = 1 / (0.5 * float((share * (x * x).sum(1)).sum()) + 1e-4)
    for k in range(rounds):
        z = x @ v
        p = np.exp(z - z.max(1, keepdims=True))
        p /= p.sum(1, keepdims=True)
        new = v + step * (x.T @ ((target - p) * share[:, None]) - 1e-4 * v)
        v = new + k / (k + 3) * (new - w)
        w = new
    return w


class Field:
    """Potentials of the field; labels are 0 (none) and 1 + place in KINDS."""

    def __init__(self, x: np.ndarray, y: np.ndarray, times: np.ndarray):
        """Rows x hold node features, then how many chain and skip neighbours have each label."""
        w = fit_weights(x, y, times) if len(y) and (y > 0).any() else np.zeros((WIDTH + 2 * LABELS, LABELS))
        self.w, chain, skip = w[:WIDTH], w[WIDTH : WIDTH + LABELS], w[WIDTH + LABELS :]
        self.chain, self.skip = np.exp((chain + chain.T) / 2), np.exp((skip + skip.T) / 2)

    def beliefs(self, local: np.ndarray, skips: list[tuple[int, int]], chain: list[tuple[int, int]]) -> np.ndarray:
        """Belief in each label of each node from its local potentials, by loopy message passing (exact on trees)."""
        edges = [(i, j, self.skip) for i, j in skips] + [(i, j, self.chain) for i, j in chain]
        if not edges:
            return local / local.sum(1, keepdims=True)
        a, b = np.array([e[0] for e in edges]), np.array([e[1] for e in edges])
        source, sink = np.concatenate([a, b]), np.concatenate([b, a])
        potential = np.array([e[2] for e in edges] * 2)
        back = np.concatenate([np.arange(len(a)) + len(a), np.arange(len(a))])
        message = np.ones((len(source), local.shape[1])) / local.shape[1]
        for _ in range(100):
            total = np.log(local)
            np.add.at(total, sink, np.log(message))
            out = total[source] - np.log(message[back])
            out = np.exp(out - out.max(1, keepdims=True))
            new = np.einsum("es,est->et", out, potential)
            new = 0.5 * message + 0.5 * new / new.sum(1, keepdims=True)
            done, message = abs(new - message).max() < 1e-6, new
            if done:
                break
        total = np.log(local)
        np.add.at(total, sink, np.log(message))
        p = np.exp(total - total.max(1, keepdims=True))
        return p / p.sum(1, keepdims=True)

    def added(self, text: str, base: list[Span]) -> list[Span]:
        more = candidates(text, base)
        if not more:
            return []
        nodes = sorted([(a, b, 1 + KINDS.index(k)) for k, a, b in base] + [(a, b, -1) for a, b in more])
        places, given = [(a, b) for a, b, _ in nodes], [g for _, _, g in nodes]
        texts = [text[a:b] for a, b in places]
        z = np.array([node_features(s, text[max(0, a - 24) : a]) for s, (a, _) in zip(texts, places, strict=True)]) @ self.w
        local = np.exp(z - z.max(1, keepdims=True)) + 1e-9
        for i, g in enumerate(given):
            if g >= 0:
                local[i] = 1e-9
                local[i, g] = 1
        p = self.beliefs(local, *neighbours(places, texts, given))
        best = p.argmax(1)
        return [(KINDS[best[i] - 1], *places[i]) for i in range(len(nodes)) if given[i] < 0 and best[i] > 0 and p[i, best[i]] >= SURE]


def training_rows(text: str) -> list[tuple[int, bool, np.ndarray]]:
    """(label, rewritten, node features and neighbours' labels) of a text's nodes, base mentions also rewritten."""
    base = base_spans(text)
    known = {k for _, a, b in base for k in keys(text[a:b])}
    nodes = [(a, b, 1 + KINDS.index(k)) for k, a, b in base]
    # candidates that repeat a base span have no label to learn from
    nodes += [(a, b, 0) for a, b in candidates(text, base) if known.isdisjoint(keys(text[a:b]))]
    nodes = sorted(sorted(nodes, key=lambda n: xxhash.xxh3_64_intdigest(f"{n[0]} {text[n[0] : n[1]]}"))[:NODES])
    places, label = [(a, b) for a, b, _ in nodes], [y for _, _, y in nodes]
    texts, out = [text[a:b] for a, b in places], []
    around = np.zeros((len(nodes), 2, LABELS))
    skips, chain = neighbours(places, texts, label)
    for kind, edges in ((0, chain), (1, skips)):
        for i, j in edges:
            around[i, kind, label[j]] += 1
            around[j, kind, label[i]] += 1
    for i, (s, y) in enumerate(zip(texts, label, strict=True)):
        before = text[max(0, places[i][0] - 24) : places[i][0]]
        out.append((y, False, np.concatenate([node_features(s, before), around[i].ravel()])))
        for other in rewritten(KINDS[y - 1], s) if y else ():
            tied = around[i].copy()
            tied[1, y] += 1
            out += [(y, True, np.concatenate([node_features(other, before), t.ravel()])) for t in (around[i], tied)]
        if y == 1:  # a handle alone is a mention only where its address is
            tied = around[i].copy()
            tied[1, y] += 1
            out.append((y, False, np.concatenate([node_features(s.split("@")[0], before), tied.ravel()])))
    return out


def fit(docs: DataFrame, sample: int = SAMPLE) -> Field:
    """A field from the nodes of at most `sample` documents."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    some = rows.select("doc_id").where("doc_id is not null").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)

    def nodes(batches):
        for batch in sliced(batches):
            out = [(y, again, x.tobytes()) for text in batch.column(1).to_pylist() for y, again, x in training_rows(text or "")]
            y, again, x = zip(*out, strict=True) if out else ((), (), ())
            yield pa.RecordBatch.from_arrays([pa.array(y, pa.int32()), pa.array(again, pa.bool_()), pa.array(x, pa.binary())], ["y", "again", "x"])

    got = rows.join(F.broadcast(some), "doc_id", "left_semi").mapInArrow(nodes, "y int, again boolean, x binary")
    got = got.groupBy("y", "again", "x").count().orderBy("y", "again", "x").toPandas()
    if not len(got):
        return Field(np.zeros((0, WIDTH + 2 * LABELS)), np.zeros(0, np.int64), np.zeros(0))
    return Field(*learnable(np.stack([np.frombuffer(b) for b in got.x]), got.y.to_numpy(), got.again.to_numpy(bool), got["count"].to_numpy(np.float64)))


def learnable(x: np.ndarray, y: np.ndarray, again: np.ndarray, times: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Without candidates that look like a rewritten mention: nobody labelled them, they may be one."""
    own = np.r_[0:14, 14 + len(CUES) : WIDTH]
    look = {r.tobytes() for r in x[again][:, own]}
    keep = np.array([bool(label) or r.tobytes() not in look for label, r in zip(y, np.ascontiguousarray(x[:, own]), strict=True)], bool)
    return x[keep], y[keep], times[keep]


def personal_data(docs: DataFrame, field: Field | None = None) -> DataFrame:
    """doc_id, counts of base spans, base_sha256, spans."""
    held = handed_out(docs.sparkSession, field or fit(docs))

    def run(batches):
        field = held()

        def find(text):
            base = base_spans(text)
            return base, field.added(text, base)

        return digested(find, KINDS, batches)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, digest_schema(KINDS))
