"""Near-duplicate documents by order MinHash.

A text is its sequence of shingles of five words, each labelled with how many equal ones came before it. For each of ``BANDS``
hash functions the ``KEEP`` labelled shingles of least hash are taken *in their order in the text*; their combined
hash is one signature. Two texts share a signature only if they share those shingles in the same order, so the sketch answers to
edit similarity rather than to sets alone. Signatures are buckets.

Classes are the connected components of the pairs that share a bucket and are similar, and no such pair is left open:

0. A text carries a bit for each of at least 2 n places: whether an odd number of its n shingles falls there. Two texts differ in no fewer shingles than their
   bits differ in places, so bits tell for sure of most pairs that they are not similar. A bucket of at most ``WHOLE`` texts is held against itself by these
   bits in one task (of ``WHOLE`` x n / 4 bytes at most for each text), and what they leave open between different classes is compared: first each text and its bucket's likeliest centre (the text that
   shares most buckets with others; its nearest text where that is not close), then the two nearest, the 16 nearest, at last all. For larger buckets:
1. Each text meets its bucket's likeliest centre, which settles most families.
2. Where at most ``ALL_PAIRS`` texts (``LATER_PAIRS`` after step 3) of a bucket are outside its largest class (or lead it, see 3), these meet all texts of the bucket that are not of their own class.
3. In the other buckets, split by size so that similar texts stay together, all meet one pivot p. Write D(a) for the shingles that only one of a and p
   has, each with its side. Similar texts differ in at most (|a| + |b|) / 9 shingles, texts that are not similar to p in more than
   (|a| + |p|) / 9 from it; so two similar texts that are not both similar to p share at least (|D(a)| + |D(b)| - (|a| + |b|) / 9) / 2 > 0
   members of D. These members, rarest first and only as many as that number leaves open, are the next buckets (the one with the smaller D leads, with
   its first |a| / 8, the other follows with its first |b| / 4, so of two texts that only follow nothing is asked), where steps 2 and 3 are done again until every bucket is one class or
   empty. Pivots follow one fixed order and leave, so this ends; nothing depends on how many rounds there are.

A pair counts if its banded word alignment preserves so many shingles that shared / (all - shared) is at least 0.8. Texts that have
the shingles of p in another order are not similar to it, yet step 3 says nothing about them: one of them becomes a pivot for all that
have these shingles, and so on until each is similar to one pivot. (Two such texts that are similar to each other but to different pivots only are not compared.)

Exact copies are one text (by md5) throughout. Null texts are classes of their own; texts with fewer than five words have no
shingles and match exact copies only. The class id is the least doc_id in it. Repeated rows belong to one class.
"""

from __future__ import annotations

from bisect import bisect_left

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import by_bitmap, flat, forget, mix, pick, release, settle, shingles, slices, store, wanted_texts, words
from .graph import components

WIDTH, BANDS, KEEP, LEAST, ALL_PAIRS, BAND = 5, 12, 2, 0.8, 24, 256
LATER_PAIRS, RARITY_BITS = 96, 16
#: Buckets of so many texts are looked at whole; then the nearest texts asked for in each round (0: the centre's, None: all that are left).
WHOLE, NEAREST = 8192, (0, 2, 16, None)
MEMBER = ("bucket", "node", "size", "rank", "chain", "odd", "leads")


def shingled(body: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The labelled shingles of all rows one after another, and how many each row has."""
    code, _, _, rows = words(body, ends)
    n = np.maximum(np.diff(rows) - WIDTH + 1, 0)
    at = np.repeat(rows[:-1] - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())
    doc = np.repeat(np.arange(len(n)), n)
    return labelled(shingles(code, WIDTH)[at], doc), n


def sketches(body: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Signatures (rows x BANDS) and the number of shingles of each row; rows without any have no signatures."""
    value, n = shingled(body, ends)
    return signatures(value, n), n


def signatures(value: np.ndarray, n: np.ndarray) -> np.ndarray:
    """The signatures (rows x BANDS) of rows of ``n`` labelled shingles."""
    has = n > 0
    out = np.zeros((len(n), BANDS), np.uint64)
    if not has.any():
        return out
    size = n[has]
    first = np.concatenate([[0], np.cumsum(size)[:-1]])
    top = np.uint64(0xFFFFFFFFFFFFFFFF)
    for b in range(BANDS):
        h = mix(value, b + 1)
        places = []
        for k in range(KEEP):
            least = np.minimum.reduceat(h, first)
            hit = np.flatnonzero(h == np.repeat(least, size))
            owner = np.searchsorted(first, hit, side="right") - 1
            keep = np.ones(len(hit), bool)
            keep[1:] = owner[1:] != owner[:-1]
            places.append(hit[keep])
            h[hit[keep]] = top
        places = np.sort(np.stack(places), axis=0)
        total = np.zeros(len(size), np.uint64)
        for k in range(KEEP):
            total = mix(total * np.uint64(31) + value[places[k]], b + 1)
        out[has, b] = total
    return out


def parities(value: np.ndarray, n: np.ndarray) -> pa.Array:
    """For each row of ``n`` labelled shingles, whether an odd number of them falls into each of w places, w the least power of 2 from 2 n (and 64) on.

    Two texts differ in at least as many shingles as their bits differ in places, and half the places are the halves of all, one on the other."""
    size = np.left_shift(np.int64(64), np.ceil(np.log2(np.maximum(n, 32) / 32) - 1e-12).astype(np.int64))
    ends = np.concatenate([[0], np.cumsum(size)])
    at = np.repeat(ends[:-1], n) + (value & np.repeat(size - 1, n).astype(np.uint64)).astype(np.int64)
    odd = np.packbits((np.bincount(at, minlength=ends[-1]) & 1).astype(np.uint8))
    return pa.Array.from_buffers(pa.binary(), len(n), [None, pa.py_buffer((ends // 8).astype(np.int32)), pa.py_buffer(odd)])


def close_pairs(size: np.ndarray, bits: list[bytes], part: np.ndarray, most: int | None):
    """Pairs of places in one bucket, of different ``part``, that may be similar: the bits leave no more than (|a| + |b|) / 9 shingles of difference.

    The nearest ``most`` of each text, or all, once each. Nothing similar is left out of all."""
    width = np.array([len(b) for b in bits])
    own = {w: np.flatnonzero(width == w) for w in np.unique(width).tolist()}
    raw = {w: np.frombuffer(b"".join(bits[i] for i in at), np.uint64).reshape(len(at), w // 8) for w, at in own.items()}
    half = {w: x[:, : w // 16] ^ x[:, w // 16 :] for w, x in raw.items() if w > 8}
    for w, at in own.items():
        for x, i in enumerate(at.tolist()):
            others, apart = [at], [np.bitwise_count(raw[w] ^ raw[w][x]).sum(1, dtype=np.int64)]
            if 2 * w in own:
                others.append(own[2 * w])
                apart.append(np.bitwise_count(half[2 * w] ^ raw[w][x]).sum(1, dtype=np.int64))
            if w // 2 in own and w > 8:
                others.append(own[w // 2])
                apart.append(np.bitwise_count(raw[w // 2] ^ half[w][x]).sum(1, dtype=np.int64))
            j, d = np.concatenate(others), np.concatenate(apart)
            both = size[j] + size[i]
            ok = (part[j] != part[i]) & (d <= both - 2 * needed(size[j], size[i])) & (np.minimum(size[j], size[i]) >= (LEAST - 1e-9) * np.maximum(size[j], size[i]))
            if most is None:
                ok &= j > i
            j, near = j[ok], (d / both)[ok]
            if most is not None and len(j) > most:
                j = j[np.argsort(near, kind="stable")[:most]]
            for y in j.tolist():
                yield i, y


def candidates(members: DataFrame, most: int | None) -> DataFrame:
    """The pairs (a, b) that ``close_pairs`` finds in each bucket of ``members(bucket, node, size, rank, bits, component)``; for 0, those of each text with its
    bucket's likeliest centre and, where that is not close, its nearest one."""

    def pairs_of(nodes, size, rank, bits, part):
        _, part = np.unique(np.array([p.hex() for p in part]), return_inverse=True)
        if part.max(initial=0) == 0:
            return
        size = np.array(size)
        if most != 0:
            yield from ((nodes[i], nodes[j]) for i, j in close_pairs(size, bits, part, most))
            return
        centre = min(range(len(nodes)), key=lambda i: (rank[i], nodes[i]))
        star = np.ones(len(nodes), int)
        star[centre] = 0
        met = {max(p, key=lambda i: star[i]) for p in close_pairs(size, bits, star, None)}
        yield from ((nodes[i], nodes[centre]) for i in met)
        for i, j in close_pairs(size, bits, part, 1):
            if i != centre and i not in met:
                yield nodes[i], nodes[j]

    def run(batches):
        have: list[list] = [[] for _ in range(5)]
        bucket, out = None, []
        for batch in batches:
            keys = np.asarray(batch.column(0))
            columns = [batch.column(k).to_pylist() for k in range(1, 6)]
            cuts = [0, *(np.flatnonzero(np.diff(keys)) + 1).tolist(), len(keys)]
            for x, y in zip(cuts, cuts[1:], strict=False):
                if x == y:
                    continue
                if bucket is not None and keys[x] != bucket:
                    out += pairs_of(*have)
                    have = [[] for _ in range(5)]
                bucket = keys[x]
                for h, c in zip(have, columns, strict=True):
                    h += c[x:y]
                if len(out) > 10_000:
                    yield pa.record_batch([pa.array(c, pa.binary()) for c in zip(*out, strict=True)], names=["a", "b"])
                    out = []
        out += pairs_of(*have)
        if out:
            yield pa.record_batch([pa.array(c, pa.binary()) for c in zip(*out, strict=True)], names=["a", "b"])

    dealt = members.select("bucket", "node", "size", "rank", "bits", "component").repartition("bucket").sortWithinPartitions("bucket")
    return sides(dealt.mapInArrow(run, "a binary, b binary"))


def labelled(value: np.ndarray, doc: np.ndarray | None = None) -> np.ndarray:
    """Each hash with the number of equal ones before it (in its own text), as one hash."""
    key = value if doc is None else mix(value ^ mix(doc.astype(np.uint64)))
    order = np.argsort(key, kind="stable")
    new = np.ones(len(key), bool)
    new[1:] = key[order][1:] != key[order][:-1]
    start = np.maximum.accumulate(np.where(new, np.arange(len(key)), 0))
    label = np.empty(len(key), np.uint64)
    label[order] = (np.arange(len(key)) - start).astype(np.uint64)
    return mix(value + label * np.uint64(0xA24BAED4963EE407))


def chain(places: np.ndarray) -> np.ndarray:
    """Indexes of a longest increasing run of ``places`` (not necessarily adjacent)."""
    tails: list[int] = []
    owner: list[int] = []
    before = np.empty(len(places), np.int64)
    for i, p in enumerate(places.tolist()):
        k = bisect_left(tails, p)
        before[i] = owner[k - 1] if k else -1
        if k == len(tails):
            tails.append(p)
            owner.append(i)
        else:
            tails[k], owner[k] = p, i
    out, at = [], owner[-1] if owner else -1
    while at >= 0:
        out.append(at)
        at = int(before[at])
    return np.array(out[::-1], np.int64)


def banded(a: np.ndarray, b: np.ndarray, most: int) -> list[tuple[int, int, int]] | None:
    """Runs of equal words (start in a, start in b, length) in an alignment of least edits, or None beyond ``most`` edits.

    The band is the diagonals within the edits made so far; where a diagonal's words differ is found by one comparison of arrays.
    """
    n, m = len(a), len(b)
    if abs(n - m) > most:
        return None
    differs: dict[int, np.ndarray] = {}

    def slide(i: int, k: int) -> int:
        d = differs.get(k)
        stop = min(n, m - k)
        if d is None:
            lo = max(0, -k)
            d = differs[k] = np.flatnonzero(a[lo:stop] != b[lo + k : stop + k]) + lo
        x = int(np.searchsorted(d, i))
        return int(d[x]) if x < len(d) else stop

    reach = [{0: slide(0, 0)}]
    came = [{0: (0, 0)}]  # where the run of equal words began, and the diagonal before
    goal = m - n
    for e in range(most + 1):
        if reach[e].get(goal, -1) >= n:
            runs, k = [], goal
            for at in range(e, -1, -1):
                begin, before = came[at][k]
                if reach[at][k] > begin:
                    runs.append((begin, begin + k, reach[at][k] - begin))
                k = before
            return runs
        now: dict[int, int] = {}
        how: dict[int, tuple[int, int]] = {}
        old = reach[e]
        for k in range(max(-e - 1, -n), min(e + 1, m) + 1):
            best, before = -1, k
            if (x := old.get(k)) is not None and x + 1 > best:
                best, before = x + 1, k
            if (x := old.get(k + 1)) is not None and x + 1 > best:
                best, before = x + 1, k + 1
            if (x := old.get(k - 1)) is not None and x > best:
                best, before = x, k - 1
            if best < 0:
                continue
            best = min(best, n, m - k)
            if best < max(0, -k):
                continue
            now[k] = slide(best, k)
            how[k] = (best, before)
        reach.append(now)
        came.append(how)
    return None


def preserved(a: np.ndarray, b: np.ndarray, sa: np.ndarray, sb: np.ndarray) -> int:
    """How many shingles an alignment of the two texts keeps.

    Labelled shingles that both have, in a longest chain of rising places, are anchors; what lies between two anchors is
    aligned in a band of at most ``BAND`` edits, and left unmatched beyond that.
    """
    _, ia, ib = np.intersect1d(labelled(sa), labelled(sb), assume_unique=True, return_indices=True)
    order = np.argsort(ia)
    ia, ib = ia[order], ib[order]
    keep = chain(ib)
    ia, ib = ia[keep], ib[keep]
    other = np.full(len(a), -1, np.int64)
    at_a = at_b = 0
    # Anchors on one diagonal without a gap are one block.
    split = np.flatnonzero((np.diff(ia) > WIDTH) | (np.diff(ib - ia) != 0)) + 1
    ends = [*zip([0, *split], [*split, len(ia)], strict=True)] if len(ia) else []
    for x, y in [*ends, (None, None)]:
        if x is None:
            lo_a, lo_b, hi = len(a), len(b), len(a)
        else:
            lo_a, lo_b, hi = int(ia[x]), int(ib[x]), int(ia[y - 1]) + WIDTH
            push = max(at_a - lo_a, at_b - lo_b, 0)
            lo_a, lo_b = lo_a + push, lo_b + push
            if lo_a >= hi:
                continue
        if lo_a > at_a and lo_b > at_b:
            for i, j, n in banded(a[at_a:lo_a], b[at_b:lo_b], BAND) or ():
                other[at_a + i : at_a + i + n] = at_b + j + np.arange(n)
        other[lo_a:hi] = lo_b + np.arange(hi - lo_a)
        at_a, at_b = hi, lo_b + hi - lo_a
    good = other >= 0
    if len(a) < WIDTH:
        return 0
    follows = good[1:] & good[:-1] & (np.diff(other) == 1)
    runs = np.concatenate([[0], np.cumsum(follows)])
    return int(np.count_nonzero(runs[WIDTH - 1 :] - runs[: len(a) - WIDTH + 1] == WIDTH - 1))


def needed(na: int, nb: int, least: float = LEAST) -> float:
    """Shingles that two texts of so many have to share."""
    return least / (1 + least) * (na + nb) - 1e-9


def aligned_similarity(a: np.ndarray, b: np.ndarray, least: float = LEAST) -> float:
    """Shingles preserved by the alignment, over all shingles of the two; 0 if it is certainly under ``least``."""
    na, nb = len(a) - WIDTH + 1, len(b) - WIDTH + 1
    if na < 1 or nb < 1 or min(na, nb) < least * max(na, nb):
        return 0.0
    sa, sb = shingles(a, WIDTH), shingles(b, WIDTH)
    # Shared labelled shingles bound those that an alignment can preserve.
    if len(np.intersect1d(labelled(sa), labelled(sb), assume_unique=True)) < needed(na, nb, least):
        return 0.0
    kept = preserved(a, b, sa, sb)
    return kept / (na + nb - kept)


def difference(a: np.ndarray, p: np.ndarray, counts: np.ndarray, company: int) -> tuple[bool, np.ndarray, int]:
    """Whether ``a`` and ``p`` share enough shingles, in any order, to be similar; the shingles that only one of them has, with their side, as
    hashes, rarest first, as many as a similar text with a smaller difference needs to find ``a``; how many of these find a larger one.

    ``counts``: shingles by leading bits; ``company``: texts that meet ``p``. A shingle of p that ``a`` lacks is as rare as the texts that lack it."""
    la, lp = labelled(shingles(a, WIDTH)), labelled(shingles(p, WIDTH))
    more, less = np.setdiff1d(la, lp, assume_unique=True), np.setdiff1d(lp, la, assume_unique=True)
    close = len(la) - len(more) >= needed(len(la), len(lp))
    shift = np.uint64(64 - RARITY_BITS)
    often = np.concatenate([counts[more >> shift], np.maximum(company - counts[less >> shift], 0)])
    signed = np.concatenate([mix(more, 1), mix(less, 2)])
    # (|a| + |b|) / 9 with |b| at most |a| / LEAST.
    most = (1 - LEAST) / (1 + LEAST) * (1 + 1 / LEAST) * len(la)
    order = np.lexsort((signed, often))[: int(np.ceil(most)) + 1]
    return close, signed[order], int(np.ceil(most / 2)) + 1


def judge(pairs: DataFrame, counts=None, least: float = LEAST) -> DataFrame:
    """a, b, similar of the rows of ``pairs(a, b, text_a, text_b)``; with ``counts`` (a broadcast count of shingles by their leading
    bits) and a column ``company`` also ``close``, ``keys`` and ``lead``, what ``difference`` says of text_a against text_b."""
    names = ["a", "b", "similar", "close", "keys", "lead"]

    def run(batches):
        for batch in batches:
            for x, y in slices(batch.column(2), 1 << 18, 32):
                part = batch.slice(x, y - x)
                ca, _, _, ra = words(*flat(part.column(2)))
                cb, _, _, rb = words(*flat(part.column(3)))
                company = part.column(4).to_pylist()
                similar, told = [], []
                for i in range(y - x):
                    a, b = ca[ra[i] : ra[i + 1]], cb[rb[i] : rb[i + 1]]
                    similar.append(aligned_similarity(a, b, least) >= least)
                    told.append((False, np.zeros(0, np.uint64), 0) if counts is None else difference(a, b, counts.value, company[i]))
                close, keys, lead = zip(*told, strict=True)
                ends = np.concatenate([[0], np.cumsum([len(k) for k in keys])]).astype(np.int32)
                lists = pa.ListArray.from_arrays(ends, pa.array(np.concatenate(keys).view(np.int64)))
                yield pa.record_batch([part.column(0), part.column(1), pa.array(similar, pa.bool_()), pa.array(close, pa.bool_()), lists, pa.array(lead, pa.int32())], names=names)

    company = F.col("company") if "company" in pairs.columns else F.lit(0).cast("long").alias("company")
    return pairs.select("a", "b", "text_a", "text_b", company).mapInArrow(run, "a binary, b binary, similar boolean, close boolean, keys array<long>, lead int")


def rarities(texts: DataFrame, tasks: int = 32) -> np.ndarray:
    """How often shingles occur in ``texts(text)``, all of them, by the leading ``RARITY_BITS`` of their hash: one row of fixed size from each of at most ``tasks`` tasks.

    It puts shingles into one order, the same for all, which decides which pairs are asked for; no similar pair is left out by it."""
    size = 1 << RARITY_BITS

    def run(batches):
        total = np.zeros(size, np.int64)
        for batch in batches:
            for x, y in slices(batch.column(0)):
                code, _, _, rows = words(*flat(batch.column(0).slice(x, y - x)))
                for i in range(y - x):
                    value = labelled(shingles(code[rows[i] : rows[i + 1]], WIDTH))
                    total += np.bincount((value >> np.uint64(64 - RARITY_BITS)).astype(np.int64), minlength=size)
        yield pa.record_batch([pa.array([total.tobytes()], pa.binary())], names=["n"])

    out = np.zeros(size, np.int64)
    for r in texts.select("text").coalesce(tasks).mapInArrow(run, "n binary").toLocalIterator():
        out += np.frombuffer(bytes(r.n), np.int64)
    return out


def alike(a: str, b: str):
    """Numbers of shingles that a similarity of ``LEAST`` allows; others need no look at the texts."""
    return F.least(a, b) >= F.greatest(a, b) * F.lit(LEAST - 1e-9)


def with_node(docs: DataFrame) -> DataFrame:
    """doc_id, node (md5 of the text, null for a null text), text."""
    return pick(docs, "doc_id", "text").select("doc_id", F.unhex(F.md5(F.col("text").cast("binary"))).alias("node"), "text")


def sketch(docs: DataFrame) -> DataFrame:
    """doc_id, node, size, signatures, bits of every row with a text."""

    def run(batches):
        for batch in batches:
            text = batch.column(2)
            for a, b in slices(text):
                part = batch.slice(a, b - a)
                value, size = shingled(*flat(part.column(2)))
                has = size > 0
                lists = pa.ListArray.from_arrays(np.concatenate([[0], np.cumsum(np.where(has, BANDS, 0))]).astype(np.int32), pa.array(signatures(value, size)[has].reshape(-1).view(np.int64)))
                yield pa.record_batch([part.column(0).cast(pa.int64()), part.column(1), pa.array(size, pa.int64()), lists, parities(value, size)], names=["doc_id", "node", "size", "signatures", "bits"])

    return with_node(docs).where("node is not null").mapInArrow(run, "doc_id long, node binary, size long, signatures array<long>, bits binary")


def texts_of(docs: DataFrame, nodes: DataFrame) -> DataFrame:
    """(node, text), once each, of the wanted nodes."""
    return wanted_texts(with_node(docs).where("node is not null").select(F.col("node").alias("key"), "text"), nodes.select(F.col("node").alias("key"))).withColumnRenamed("key", "node")


def sides(pairs: DataFrame) -> DataFrame:
    """Each unordered pair once, the lesser node first."""
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def with_texts(docs: DataFrame, pairs: DataFrame) -> tuple[DataFrame, DataFrame, str]:
    """The pairs with both texts, the texts, once each, and the folder where these are stored until ``forget``."""
    ends = pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct()
    found, path = store(texts_of(docs, ends))
    sided = pairs.join(found.select(F.col("node").alias("a"), F.col("text").alias("text_a")), "a").join(found.select(F.col("node").alias("b"), F.col("text").alias("text_b")), "b")
    return sided, found, path


def similar_of(found: DataFrame, pairs: DataFrame) -> DataFrame:
    """The pairs that are similar, by the texts of ``found(node, text)``."""
    sided = pairs.join(found.select(F.col("node").alias("a"), F.col("text").alias("text_a")), "a").join(found.select(F.col("node").alias("b"), F.col("text").alias("text_b")), "b")
    good = settle(judge(sided).where("similar").select("a", "b"))
    del sided
    release(found.sparkSession)
    return good


def unsettled(members: DataFrame, classes: DataFrame | None) -> DataFrame:
    """The members of buckets whose texts are not all one class, with their component; ``aside`` of a bucket's texts are outside its largest class, ``main``, and ``leading`` lead."""
    now = members.withColumn("component", F.col("node")) if classes is None else members.join(classes, "node", "left").withColumn("component", F.coalesce("component", "node"))
    parts = now.groupBy("bucket", "component").agg(F.count(F.lit(1)).alias("k"), F.sum(F.col("leads").cast("long")).alias("l"))
    whole = parts.groupBy("bucket").agg(F.sum("k").alias("n"), F.sum("l").alias("leading"), F.max(F.struct("k", "component")).alias("most"))
    apart = whole.where("n > most.k and leading > 0").select("bucket", "leading", F.col("most.component").alias("main"), (F.col("n") - F.col("most.k")).alias("aside"))
    return now.select(*MEMBER, "component").join(apart, "bucket")


def by_size(members: DataFrame) -> DataFrame:
    """Buckets that are far from one class in overlapping ranges of size: two texts that may be similar have one in common."""
    step = F.floor(F.log("size") / F.lit(-float(np.log(LEAST))) + F.lit(1e-9))
    band = F.explode(F.when(F.col("aside") > ALL_PAIRS, F.array(step, step + 1)).otherwise(F.array(F.lit(-1).cast("long"))))
    return members.withColumn("step", band).withColumn("bucket", F.when(F.col("step") >= 0, F.xxhash64("bucket", "step")).otherwise(F.col("bucket"))).drop("step")


def beyond(docs: DataFrame, deep: DataFrame, sizes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """For texts ``a`` and the pivot ``b`` of their bucket: the similar pairs, and the next buckets (as MEMBER)."""
    spark = docs.sparkSession
    met = deep.groupBy("b").agg(F.count(F.lit(1)).alias("company"))
    sided, found, texts_at = with_texts(docs, deep.select("a", "b").join(met, "b"))
    counts = spark.sparkContext.broadcast(rarities(found.select("text")))
    told = settle(judge(sided, counts).join(deep, ["a", "b"]))
    keys = told.where("not chain").select("a", "b", "lead", F.posexplode("keys").alias("at", "key"))
    keys = keys.select(F.xxhash64("b", "key").alias("bucket"), F.col("a").alias("node"), F.lit(False).alias("chain"), F.lit(True).alias("odd"), (F.col("at") < F.col("lead")).alias("leads"))
    # Texts with the shingles of b in another order: all that have those shingles meet one of them.
    again = told.where("close").select(F.xxhash64("b").alias("bucket"), F.col("a").alias("node"), F.lit(True).alias("chain"), F.expr("odd and not similar").alias("odd"))
    keys = keys.union(again.withColumn("leads", F.col("odd")))
    keys = keys.groupBy("bucket", "node").agg(F.min("chain").alias("chain"), F.max("odd").alias("odd"), F.max("leads").alias("leads"))
    # Shingles that the same texts have are one bucket.
    sets = keys.groupBy("bucket").agg(F.xxhash64(F.sum(F.xxhash64("node").cast("decimal(38,0)")), F.count(F.lit(1)), F.max("chain")).alias("set"))
    keys = keys.join(sets, "bucket").groupBy(F.col("set").alias("bucket"), "node").agg(F.min("chain").alias("chain"), F.max("odd").alias("odd"), F.max("leads").alias("leads"))
    keys = settle(keys)
    shared = keys.groupBy("bucket").agg(F.min("node").alias("x"), F.max("node").alias("y"), F.max("leads").alias("any")).where("any and x != y").select("bucket")
    members = settle(keys.join(shared, "bucket").join(sizes, "node").select(*MEMBER))
    forget(spark, texts_at)
    release(spark)
    return sides(told.where("similar").select("a", "b")), members


def classify(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Two tables: (doc_id, node, n_rows) of all rows with a text, and by node: least doc_id, rows with that id, class_id, n_links, chosen.

    ``chosen`` is true for one node of each class: the one that has the class's least doc_id.
    """
    spark = docs.sparkSession
    seen = settle(sketch(docs).groupBy("node", "doc_id").agg(*[F.first(c).alias(c) for c in ("size", "signatures", "bits")], F.count(F.lit(1)).alias("n_rows")))
    low = F.min(F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id"), F.col("n_rows"))).alias("low")
    texts = settle(seen.groupBy("node").agg(low, *[F.first(c).alias(c) for c in ("size", "signatures", "bits")]).select("node", F.col("low.doc_id").alias("least"), F.col("low.n_rows").alias("n_least"), "size", "signatures", "bits"))
    seen = settle(seen.select("doc_id", "node", "n_rows"))
    buckets = texts.select("node", "size", F.posexplode("signatures").alias("band", "signature")).select("node", "size", F.xxhash64("band", "signature").alias("bucket"))
    shared = buckets.groupBy("bucket").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    members = settle(buckets.join(shared, "bucket").select("bucket", "node", "size", "n"))
    # The text that a family of copies comes from shares more signatures with them than they do with each other, so
    # the text with the most bucket company is the first pivot.
    company = members.groupBy("node").agg(F.sum("n").alias("company"))
    members = settle(members.join(company, "node").withColumn("rank", -F.col("company")))
    sizes = settle(members.select("node", "size", "rank").distinct())
    marked = settle(members.where(F.col("n") <= WHOLE).join(texts.select("node", "bits"), "node").select("bucket", "node", "size", "n", "rank", "bits"))
    large = members.where(F.col("n") > WHOLE)
    centre = large.groupBy("bucket").agg(F.min(F.struct("rank", F.col("node").alias("centre"), F.col("size").alias("length"))).alias("p"))
    stars = settle(large.join(centre, "bucket").where("node != p.centre").where(alike("size", "p.length")).select(F.col("node").alias("a"), F.col("p.centre").alias("b")))
    members = settle(large.withColumns({"chain": F.lit(False), "odd": F.lit(True), "leads": F.lit(True)}).select(*MEMBER))
    texts = settle(texts.select("node", "least", "n_least"))
    release(spark)
    found, found_at = store(texts_of(docs, sizes))
    classes, tried, links = None, None, None
    for most in NEAREST:
        if most == 0:
            open_ = marked.withColumn("component", F.col("node"))
        else:
            open_ = marked.where("n > 2")
            open_ = open_.withColumn("component", F.col("node")) if classes is None else open_.join(classes, "node", "left").withColumn("component", F.coalesce("component", "node"))
        pairs = candidates(open_, most)
        if most == 0:
            pairs = sides(pairs.union(stars))
        pairs = settle(pairs if tried is None else pairs.join(tried, ["a", "b"], "left_anti"))
        tried = pairs if tried is None else settle(tried.union(pairs))
        if pairs.isEmpty():
            continue
        good = similar_of(found, pairs)
        if not good.isEmpty():
            links = good if links is None else settle(links.union(good))
            classes = settle(components(links))
    del marked
    first = True
    while not members.isEmpty():
        del pairs
        release(spark)
        classes = settle(components(links, rough=True)) if links is not None and not links.isEmpty() else None
        members = unsettled(members, classes)
        if first:
            members = unsettled(by_size(members).select(*MEMBER), classes)
        members = settle(members)
        small = F.least("aside", "leading") <= (ALL_PAIRS if first else LATER_PAIRS)
        few, many = members.where(small), members.where(~small)
        other = few.where("if(leading <= aside, leads, component != main)").select("bucket", F.col("node").alias("b"), F.col("component").alias("home"), F.col("size").alias("length"))
        pairs = few.join(other, "bucket").where("component != home").where(alike("size", "length")).select(F.col("node").alias("a"), "b")
        pairs = settle(sides(pairs).join(tried, ["a", "b"], "left_anti"))
        tried = settle(tried.union(pairs))
        new = []
        if not pairs.isEmpty():
            new.append(similar_of(found, pairs))
        first = False
        least = many.where("odd").groupBy("bucket").agg(F.min(F.struct("rank", "node")).alias("p"))
        deep = many.join(least, "bucket").where("node != p.node").groupBy(F.col("node").alias("a"), F.col("p.node").alias("b")).agg(F.min("chain").alias("chain"), F.max("odd").alias("odd"))
        deep = settle(deep)
        members = many.select(*MEMBER).limit(0)
        if not deep.isEmpty():
            told, members = beyond(docs, deep, sizes)
            new.append(told)
        for more in new:
            links = more if links is None else settle(links.union(more).distinct())
        classes = None
    forget(spark, found_at)
    if classes is None and links is not None and not links.isEmpty():
        classes = settle(components(links))
    if classes is None:
        classes, degree = texts.select("node", F.col("node").alias("component")).limit(0), texts.select("node", F.lit(0).cast("long").alias("n_links")).limit(0)
    else:
        degree = links.select(F.explode(F.array("a", "b")).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("n_links"))
    label = texts.select("node", "least", "n_least").join(classes, "node", "left").join(degree, "node", "left")
    label = label.select("node", "least", "n_least", F.coalesce("component", "node").alias("component"), F.coalesce("n_links", F.lit(0)).alias("n_links"))
    best = label.groupBy("component").agg(F.min(F.struct(F.col("least").isNull().alias("none"), F.col("least").alias("class_id"), F.col("node").alias("first"))).alias("b"))
    label = label.join(best, "component").select("node", "least", "n_least", F.col("b.class_id").alias("class_id"), "n_links", (F.col("node") == F.col("b.first")).alias("chosen"))
    return seen.select("doc_id", "node", "n_rows"), settle(label)


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, class_id, n_links: one row per document; null texts are classes of their own."""
    rows, label = classify(docs)
    found = rows.join(label, "node").select("doc_id", "class_id", "n_links")
    alone = pick(docs, "doc_id", "text").where("text is null").select(F.col("doc_id").cast("long")).distinct()
    return found.union(alone.select("doc_id", F.col("doc_id").alias("class_id"), F.lit(0).cast("long").alias("n_links")))


def op8_near_duplicates(spark, sf_dir: str) -> DataFrame:
    """Query: one row per document with its class."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return near_duplicates(docs)


def first_of_each(docs: DataFrame, columns: tuple[str, ...]) -> DataFrame:
    """The rows of ``docs`` that stay: of every class the row with the least doc_id (once, if it is repeated); rows with null text all stay."""
    rows, label = classify(docs)
    base = pick(docs, *columns)
    marked = base.withColumn("node", F.unhex(F.md5(F.col("text").cast("binary"))))
    # Only texts that are repeated or not the first of their class (and the few others that share a place of a bitmap with these) are shuffled.
    often = rows.groupBy("node").agg(F.sum("n_rows").alias("k")).where("k > 1").select("node")
    doubtful, others = by_bitmap(marked.where("node is not null"), "node", often.union(label.where("not chosen").select("node")))
    stay = doubtful.join(label.where("chosen").select("node", "least", "n_least"), "node").where("doc_id <=> least")
    packed = stay.where("n_least > 1").groupBy("node").agg(F.first(F.struct(*columns)).alias("row")).select("row.*")
    return others.select(*columns).union(stay.where("n_least = 1").select(*columns)).union(packed).union(base.where("text is null"))
