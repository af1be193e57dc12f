"""N-gram Jaccard join by token-combination prefixes.

Tokens (hashed word shingles) fall into classes by document frequency: class 1 holds the rare
ones, class k > 1 the tokens of at least FREQUENT[k - 2] of all documents. All sets order their
tokens alike, rare classes first. A set x whose partners share at least o = ceil(t |x|) tokens
takes the shortest prefix with sum over classes of max(0, tokens in class k - (k - 1)) at least
|x| - o + 1; it is indexed under every k-combination of its prefix tokens of class k. Two sets
that link share a combination: the prefix that ends first would otherwise hold at most k - 1
common tokens of each class and so leave more than |x| - o tokens out. Sets too small for such
a prefix link only with equal sets.

Equal sets are one node. Buckets are not expanded into pairs: each member is compared with its
bucket's smallest and largest member, and only members that are then in different components
meet, in large buckets block by block without rows for pairs. A parity bitmap bounds the symmetric
difference from below and drops pairs before any text moves; what remains is verified on whole
shingle sets.

Defined cases: null or empty texts have no shingles and link with nothing; a null doc_id gets a
null component and gives its set no representative; repeated rows return as often as they come;
texts of any length count whole, a word of any length is one word; a similarity of just the threshold
links; other columns are ignored, whatever their names. Thresholds under 50 percent are refused, as
the bound compares bitmaps of neighbouring widths only.
"""

from __future__ import annotations

import zlib
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import connected_components, cut, discard, membership, mixed, shingle_sets, sliced

#: Shares of all documents from which on a token is of class 2, 3, ...
FREQUENT = (1 / 1000,)
#: Bits from which on a bitmap has one bit a token at least, not four.
WIDE = 4096
#: Buckets of more members are compared in blocks of BLOCKED members.
FEW, BLOCKED = 8, 2048
#: Tokens counted together in a task.
BLOCK = 1_000_000


def set_id(tokens: np.ndarray) -> int:
    return xxhash.xxh3_64_intdigest(tokens.tobytes()) - 2**63


def classes_of(tokens: np.ndarray, frequent: np.ndarray, level: np.ndarray) -> np.ndarray:
    """Class of each token; frequent is sorted, level holds its classes."""
    if not len(frequent):
        return np.ones(len(tokens), np.int64)
    at = np.minimum(np.searchsorted(frequent, tokens), len(frequent) - 1)
    return np.where(frequent[at] == tokens, level[at], 1)


def signatures(tokens: np.ndarray, frequent: np.ndarray, level: np.ndarray, percent: int) -> np.ndarray:
    """64-bit signatures of a set: single rare tokens, combinations of frequent ones."""
    n = len(tokens)
    need = n - -(-percent * n // 100) + 1
    kind = classes_of(tokens, frequent, level)
    order = np.lexsort((tokens, kind))
    tokens, kind = tokens[order], kind[order]
    rank = np.arange(n) - np.searchsorted(kind, kind)
    useful = np.cumsum(rank >= kind - 1)
    if useful[-1] < need:
        return np.zeros(0, np.uint64)
    end = int(np.searchsorted(useful, need)) + 1
    tokens, kind = tokens[:end], kind[:end]
    out = [tokens[kind == 1]]
    for k in np.unique(kind[kind > 1]):
        own = tokens[kind == k]
        pick = np.array(list(combinations(range(len(own)), int(k))), np.int64).reshape(-1, int(k))
        h = np.full(len(pick), int(k), np.uint64)
        for j in range(int(k)):
            h = mixed(h * np.uint64(0x9E3779B97F4A7C15) + own[pick[:, j]])
        out.append(h)
    return np.concatenate(out)


def bitmap(tokens: np.ndarray) -> bytes:
    """Parity of the tokens at each of 2^b bits: four times the least power of two not below their number, or WIDE, or that power."""
    least = 1 << int(len(tokens) - 1).bit_length()
    bits = max(64, min(4 * least, max(least, WIDE)))
    odd = np.bincount((tokens & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def may_link(n: int, a: bytes, m: int, b: bytes, percent: int) -> bool:
    """Exact bound: False only if the sets of sizes n, m with these bitmaps can't link."""
    if 100 * min(n, m) < percent * max(n, m):
        return False
    x, y, bits = int.from_bytes(a, "little"), int.from_bytes(b, "little"), 8 * max(len(a), len(b))
    while bits > 8 * min(len(a), len(b)):
        bits //= 2
        low = (1 << bits) - 1
        x, y = (x ^ (x >> bits)) & low if len(a) * 8 > bits else x, (y ^ (y >> bits)) & low if len(b) * 8 > bits else y
    return (x ^ y).bit_count() <= n + m - 2 * -(-percent * (n + m) // (100 + percent))


def near_pairs(sid: np.ndarray, part: np.ndarray, n: np.ndarray, bits: list[bytes], side: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of different components that the bound leaves; side 0 meets side 0 and 1 if both are there, else itself."""
    width, left, right = np.array([len(b) for b in bits]), [], []
    two = bool(side.any() and not side.all())
    for w in np.unique(width):
        own = np.flatnonzero(width == w)
        x = np.frombuffer(b"".join(bits[i] for i in own), np.uint64).reshape(len(own), w // 8)
        more = np.flatnonzero(width == 2 * w)
        y = np.frombuffer(b"".join(bits[i] for i in more), np.uint64).reshape(len(more), 2, w // 8)
        at, z = np.concatenate([own, more]), np.concatenate([x, y[:, 0] ^ y[:, 1]]) if len(more) else x
        for i in range(len(own)):
            to = slice(i + 1, len(at))
            j = at[to]
            both = n[j] + n[own[i]]
            ok = (part[j] != part[own[i]]) & (100 * np.minimum(n[j], n[own[i]]) >= percent * np.maximum(n[j], n[own[i]]))
            if two:
                ok &= side[j] != side[own[i]]
            k = np.flatnonzero(ok)
            if len(k):
                apart = np.bitwise_count(z[to][k] ^ x[i]).sum(1, dtype=np.int64)
                k = k[apart <= both[k] - 2 * -(-percent * both[k] // (100 + percent))]
                left.append(np.full(len(k), sid[own[i]]))
                right.append(sid[j[k]])
    none = np.zeros(0, np.int64)
    a, b = np.concatenate([none, *left]), np.concatenate([none, *right])
    return np.minimum(a, b), np.maximum(a, b)


def linked(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    both = len(np.intersect1d(x, y, assume_unique=True))
    return 100 * both >= percent * (len(x) + len(y) - both)


def sets_and_counts(docs: DataFrame, k: int) -> DataFrame:
    """A row for each document (doc_id, n, sid) and rows (token, df) for what is frequent in a block of documents."""

    def run(batches):
        held, size, documents = [], 0, 0

        def counted():
            token, df = np.unique(np.concatenate(held), return_counts=True)
            keep = df >= max(2, FREQUENT[0] * documents)
            z = pa.nulls(int(keep.sum()), pa.int64())
            return pa.RecordBatch.from_arrays([z, z, z, pa.array(token[keep].view(np.int64)), pa.array(df[keep])], ["doc_id", "n", "sid", "token", "df"])

        for batch in sliced(batches):
            n, sid = [], []
            for s in shingle_sets(batch.column(1).to_pylist(), k):
                n.append(len(s))
                sid.append(set_id(s) if len(s) else None)
                if len(s):
                    held.append(s)
                    size, documents = size + len(s), documents + 1
                if size > BLOCK:
                    yield counted()
                    held, size, documents = [], 0, 0
            z = pa.nulls(len(n), pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(sid, pa.int64()), z, z], ["doc_id", "n", "sid", "token", "df"])
        if held:
            yield counted()

    return docs.mapInArrow(run, "doc_id long, n long, sid long, token long, df long")


def frequent_tokens(counts: DataFrame, documents: int) -> tuple[np.ndarray, np.ndarray]:
    """Tokens of class 2 and more with their classes, to be broadcast.

    A token counts if blocks saw it in FREQUENT[0] of all documents, so that at most (mean set
    size) / FREQUENT[0] tokens can: the bound doesn't grow with the number of documents.
    """
    few = FREQUENT[0] * documents
    got = counts.groupBy("token").agg(F.sum("df").alias("df")).where(F.col("df") >= max(few, 8)).toPandas()
    token = got.token.to_numpy(np.int64).view(np.uint64)
    level = 1 + np.searchsorted(np.array(FREQUENT) * documents, got.df.to_numpy(np.float64), side="right").clip(1)
    order = np.argsort(token)
    return token[order], level[order].astype(np.int64)


def similarity_components(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id: documents linked by Jaccard similarity of k-word shingles of percent / 100 or more."""
    if not 50 <= percent <= 100:
        raise ValueError("percent must be from 50 to 100")
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    keyed = docs.select("text", F.xxhash64("text").alias("key")).where("text is not null")
    first = cut(sets_and_counts(docs, k), "sets")
    rows = first.where("n is not null").select("doc_id", "n", "sid")
    count = rows.count()
    frequent = spark.sparkContext.broadcast(frequent_tokens(first.where("token is not null"), count))

    def indexed(batches):
        seen, (token, level) = set(), frequent.value
        for batch in sliced(batches):
            out = []
            for s, key in zip(shingle_sets(batch.column(0).to_pylist(), k), batch.column(1).to_pylist(), strict=True):
                if len(s) and (sid := set_id(s)) not in seen:
                    if len(seen) > 200_000:
                        seen.clear()
                    seen.add(sid)
                    out.append((sid, len(s), bitmap(s), key, signatures(s, token, level, percent).view(np.int64)))
            sid, n, bits, key, sigs = zip(*out, strict=True) if out else ((), (), (), (), ())
            yield pa.RecordBatch.from_arrays([pa.array(sid, pa.int64()), pa.array(n, pa.int64()), pa.array(bits, pa.binary()), pa.array(key, pa.int64()), pa.array(list(sigs), pa.list_(pa.int64()))], ["sid", "n", "bits", "key", "sigs"])

    # equal sets of one task are one row here; those of several tasks meet in sets and in their buckets
    made = cut(keyed.mapInArrow(indexed, "sid long, n long, bits binary, key long, sigs array<long>"), "indexed")
    sets = cut(made.select("sid", "n", "bits", "key").dropDuplicates(["sid"]), "distinct")
    # one exchange: a bucket's smallest and largest member are found where its members meet
    own = Window.partitionBy("sig")
    entry = made.select("sid", "n", F.explode("sigs").alias("sig"))
    entry = entry.withColumns({"low": F.min(F.struct("sid", "n")).over(own), "high": F.max(F.struct("sid", "n")).over(own)}).where("low.sid < high.sid")
    entry = cut(entry.dropDuplicates(["sig", "sid"]), "buckets")
    discard(made)
    size = sets.select("sid", "n", "bits", "key")

    def bounded(batches):
        for batch in sliced(batches):
            c = {name: batch.column(name).to_pylist() for name in ("n", "bits", "m", "bits_b")}
            keep = [may_link(*x, percent) for x in zip(c["n"], c["bits"], c["m"], c["bits_b"], strict=True)]
            yield batch.select(["a", "b", "key_a", "key_b"]).filter(pa.array(keep, pa.bool_()))

    def verified(batches):
        read = lambda bodies: shingle_sets([zlib.decompress(z).decode("utf-8", "surrogatepass") for z in bodies], k)
        for batch in sliced(batches, 64):
            ids, bodies = batch.column("b").to_pylist(), batch.column("body_b").to_pylist()
            one = dict(zip(ids, bodies, strict=True))
            one = dict(zip(one, read(one.values()), strict=True))
            keep = [linked(x, one[b], percent) for x, b in zip(read(batch.column("body_a").to_pylist()), ids, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], ["a", "b"]).filter(pa.array(keep, pa.bool_()))

    def links(pairs: DataFrame) -> DataFrame:
        """Those of the pairs (a, b) that link."""
        left = size.select(F.col("sid").alias("a"), "n", "bits", F.col("key").alias("key_a"))
        right = size.select(F.col("sid").alias("b"), F.col("n").alias("m"), F.col("bits").alias("bits_b"), F.col("key").alias("key_b"))
        near = pairs.join(left, "a").join(right, "b").select("a", "b", "n", "bits", "m", "bits_b", "key_a", "key_b")
        near = cut(near.mapInArrow(bounded, "a long, b long, key_a long, key_b long"), "near")
        some = near.select(F.col("key_a").alias("key")).union(near.select(F.col("key_b").alias("key"))).distinct()
        passing = membership(some)

        def compressed(batches):
            wanted, seen = passing(), set()
            for batch in sliced(batches):
                batch = batch.filter(pa.array(wanted(batch.column(1).to_numpy())))
                out = []
                for text, key in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                    if key not in seen:
                        if len(seen) > 200_000:
                            seen.clear()
                        seen.add(key)
                        out.append((key, zlib.compress(text.encode("utf-8", "surrogatepass"), 3)))
                key, body = zip(*out, strict=True) if out else ((), ())
                yield pa.RecordBatch.from_arrays([pa.array(key, pa.int64()), pa.array(body, pa.binary())], ["key", "body"])

        # only texts that the filter lets pass move; the join takes out what passed by chance
        body = keyed.mapInArrow(compressed, "key long, body binary").join(some, "key", "left_semi")
        body = cut(body.dropDuplicates(["key"]), "bodies")
        wide = near.join(body.select(F.col("key").alias("key_a"), F.col("body").alias("body_a")), "key_a")
        wide = wide.hint("merge").join(body.select(F.col("key").alias("key_b"), F.col("body").alias("body_b")).hint("merge"), "key_b")
        out = cut(wide.select("a", "b", "body_a", "body_b").mapInArrow(verified, "a long, b long"), "links")
        discard(near, body)
        return out

    fits = lambda n, m: f"100 * {n} >= {percent} * {m} and 100 * {m} >= {percent} * {n}"
    pairs = entry.where("sid <> low.sid").where(fits("n", "low.n")).select(F.col("sid").alias("a"), F.col("low.sid").alias("b")).union(
        entry.where("sid <> low.sid and sid <> high.sid").where(fits("n", "high.n")).select(F.col("sid").alias("a"), F.col("high.sid").alias("b"))
    )
    found = links(pairs.distinct())
    part = cut(connected_components(found), "parts")
    # members of one bucket that are still in different components; pairs with low and high are done
    of = entry.select("sig", "sid", "n", F.col("low.sid").alias("low"), F.col("high.sid").alias("high"))
    of = of.join(part.withColumnRenamed("node", "sid"), "sid", "left").withColumn("part", F.coalesce("component", "sid")).drop("component")
    mixed_up = of.groupBy("sig").agg(F.min("part").alias("p"), F.max("part").alias("q")).where("p < q").select("sig")
    of = of.join(mixed_up, "sig", "left_semi").where("sid <> low and sid <> high")
    of = cut(of.select("sig", "low", "sid", "part", "n"), "open")
    discard(entry)
    many = of.groupBy("sig").agg(F.count("*").alias("members"))
    few = of.join(many.where(F.col("members") <= FEW), "sig")
    x, y = few.alias("x"), few.alias("y")
    rest = x.join(y, F.expr("x.sig = y.sig and x.sid < y.sid and x.part <> y.part and " + fits("x.n", "y.n")))
    rest = rest.select(F.col("x.sid").alias("a"), F.col("y.sid").alias("b"))
    # large buckets with one smallest member hold mostly the same sets: they are compared together, once
    big = of.join(many.where(F.col("members") > FEW), "sig").select("low", "sid", "part", "n").distinct()
    blocks = big.groupBy("low").agg(F.ceil(F.count("*") / BLOCKED).alias("nb"))
    big = big.join(blocks, "low").withColumn("own", F.pmod(F.xxhash64("sid"), F.col("nb")))
    big = big.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    big = big.select("low", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), (F.col("own") > F.col("other")).alias("side"), "sid", "part", "n")
    big = big.join(sets.select("sid", "bits"), "sid")

    def blocked(block: pa.Table) -> pa.Table:
        c = {name: block.column(name).to_numpy() for name in ("sid", "part", "n", "side")}
        a, b = near_pairs(c["sid"], c["part"], c["n"], block.column("bits").to_pylist(), c["side"], percent)
        return pa.table({"a": a, "b": b})

    rest = rest.union(big.groupBy("low", "i", "j").applyInArrow(blocked, "a long, b long"))
    rest = cut(rest.distinct(), "rest")
    discard(of)
    if rest.limit(1).count():
        done = part.select(F.col("node").alias("a"), F.col("component").alias("b"))
        part = cut(connected_components(done.union(links(rest))), "parts")
    discard(sets, rest, found)
    node = rows.groupBy("sid").agg(F.min("doc_id").alias("first_id")).where("sid is not null")
    node = node.join(part.withColumnRenamed("node", "sid"), "sid", "left").withColumn("part", F.coalesce("component", "sid"))
    lowest = node.groupBy("part").agg(F.min("first_id").alias("component_id"))
    node = node.join(lowest, "part").select("sid", "component_id")
    return rows.join(node, "sid", "left").select(
        "doc_id",
        F.col("n").alias("n_shingles"),
        F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")).alias("component_id"),
    )
