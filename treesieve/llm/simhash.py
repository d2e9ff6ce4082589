"""SimHash near-dedup with a generalised pigeonhole index.

Fingerprints of 64 bits link if they differ in at most ``tau`` bits.  The bits
are dealt into partitions, correlated ones together, and partition i gets a
threshold t_i of its own, where the t_i + 1 sum to tau + 1.  Two linked
fingerprints then differ by at most t_i in some partition i, for if every
partition differed by t_i + 1 or more, the whole would differ by over tau.
Partitions and thresholds are chosen by dynamic programming on the candidates
that the bits' statistics over all fingerprints let expect.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce
from math import comb

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialize, one_of_each, text_tag, whole_text
from .components import connected_components

BITS = 64
#: A bucket beyond this many fingerprints is dealt out again by bits that it does not share yet.
BLOCK = 4096
#: Fingerprints of which all pairs are held against each other to foresee candidates; decides costs, never links.
SAMPLE = 2048
#: Buckets that have fewer bits left to differ in are dealt out no further.
LEAST_BITS = 16
#: Relative cost of a signature row against a pair compared.
ROW_COST, PAIR_COST = 200.0, 1.0


def fingerprint(raw: bytes, shingle: int = 4, seed: int = 42) -> int:
    """The SimHash of a UTF-8 text as an unsigned integer; 0 for a text without words.

    A-Z is lowered and words lie between white space [\\x20\\x09-\\x0D].  A bit
    is 1 if it is set in over half of the shingles' XXH64, repeats included.
    """
    words = raw.lower().split()
    if not words:
        return 0
    if len(words) <= shingle:
        return xxhash.xxh64_intdigest(b" ".join(words), seed)
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    digest = xxhash.xxh64_intdigest
    hashes = [digest(joined[a:b], seed) for a, b in zip(starts[: len(words) - shingle + 1].tolist(), ends[shingle - 1 :].tolist(), strict=True)]
    return majority(np.array(hashes, np.uint64))


def majority(hashes: np.ndarray) -> int:
    """Bits set in over half of the hashes."""
    counts = np.zeros(BITS, np.int64)
    for at in range(0, len(hashes), 1 << 16):  # bounded memory for very long texts
        part = np.ascontiguousarray(hashes[at : at + (1 << 16)])
        counts += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return sum(1 << k for k in np.flatnonzero(2 * counts > len(hashes)).tolist())


def fingerprints(text: Column, shingle: int = 4, seed: int = 42) -> Column:
    """The fingerprint of a text column as bigint (the same 64 bits)."""

    @F.arrow_udf("bigint")
    def run(texts: pa.Array) -> pa.Array:
        found = np.array([fingerprint(x or b"", shingle, seed) for x in texts.cast(pa.binary()).to_pylist()], np.uint64)
        return pa.array(found.view(np.int64))

    return run(text)


# ---------------------------------------------------------------- planning


@dataclass(frozen=True)
class Plan:
    """Bits and threshold of each partition; a threshold of -1 leaves a partition out."""

    groups: tuple[tuple[int, ...], ...]
    thresholds: tuple[int, ...]


def bit_statistics(prints: DataFrame) -> tuple[int, np.ndarray]:
    """Number of fingerprints, and for each two bits the number that have both set.

    64 rows of 64 counts leave each task, whatever it has read.
    """

    def gram(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((BITS, BITS + 1))
        for batch in batches:
            fp = np.asarray(batch.column(0)).astype(np.int64)
            for at in range(0, len(fp), 1 << 15):
                part = np.ascontiguousarray(fp[at : at + (1 << 15)])
                bits = np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(np.float32)
                total[:, :BITS] += bits.T @ bits
                total[0, BITS] += len(part)
        i = np.repeat(np.arange(BITS), BITS + 1)
        j = np.tile(np.arange(BITS + 1), BITS)
        yield pa.RecordBatch.from_arrays([pa.array(i), pa.array(j), pa.array(total.ravel().astype(np.int64))], ["i", "j", "n"])

    rows = prints.mapInArrow(gram, "i bigint, j bigint, n bigint").groupBy("i", "j").agg(F.sum("n").alias("n")).collect()
    table = np.zeros((BITS, BITS + 1))
    for r in rows:
        table[r["i"], r["j"]] = r["n"]
    return int(table[0, BITS]), table[:, :BITS]


def correlation(n: int, both: np.ndarray) -> np.ndarray:
    """Absolute correlations of the bits."""
    p = np.diag(both) / max(n, 1)
    spread = np.sqrt(np.maximum(p * (1 - p), 1e-12))
    return np.abs((both / max(n, 1) - np.outer(p, p)) / np.outer(spread, spread))


def group_bits(strength: np.ndarray, m: int, bits: tuple[int, ...] = tuple(range(BITS))) -> list[list[int]]:
    """m groups of even size; each grows by the bit most correlated with those it has."""
    left, groups = set(bits), []
    for k in range(m):
        size = len(bits) // m + (k < len(bits) % m)
        first = max(left, key=lambda b: (strength[b, sorted(left)].sum(), -b))
        group = [first]
        left.discard(first)
        while len(group) < size:
            nxt = max(left, key=lambda b: (strength[b, group].sum(), -b))
            group.append(nxt)
            left.discard(nxt)
        groups.append(sorted(group))
    return groups


def agree_within(p: np.ndarray, t: int) -> float:
    """Chance that two fingerprints differ in at most t bits whose set shares are p, if the bits were independent."""
    dist = np.zeros(t + 2)
    dist[0] = 1.0
    for q in 2 * p * (1 - p):
        dist[1:] = dist[1:] * np.append(np.full(t, 1 - q), 1.0) + dist[:-1] * q
        dist[0] *= 1 - q
    return float(dist[: t + 1].sum())


def mask_of(bits) -> int:
    return sum(1 << b for b in bits)


def sampled(prints: DataFrame) -> np.ndarray:
    """SAMPLE of the distinct fingerprints, by a hash of them."""
    rows = prints.select("fp").distinct().orderBy(F.xxhash64("fp"), "fp").limit(SAMPLE).collect()
    return np.array([r["fp"] for r in rows], np.int64).view(np.uint64)


def distance_counts(sample: np.ndarray, mask: int) -> np.ndarray:
    """How many of the sample's pairs differ in 0, 1, ... of the masked bits, by their joint values."""
    out = np.zeros(BITS + 1, np.int64)
    own = sample & np.uint64(mask)
    for k in range(len(own) - 1):
        out += np.bincount(np.bitwise_count(own[k + 1 :] ^ own[k]), minlength=BITS + 1)
    return out


def expected_shares(sample: np.ndarray, p: np.ndarray, group: list[int], tau: int) -> list[float]:
    """For each threshold up to tau the share of pairs that differ in no more of the group's bits.

    Counted on the sample's pairs, as the bits of a group go together; what
    independent bits would give weighs as one pair more, for shares too small to count.
    """
    counts = distance_counts(sample, mask_of(group))
    return [(counts[: t + 1].sum() + agree_within(p[group], t)) / (counts.sum() + 1) for t in range(tau + 1)]


def plan(
    n: int, both: np.ndarray, tau: int, choices: tuple[int, ...] = (2, 3, 4, 5, 6), *, sample: np.ndarray | None = None, bits: tuple[int, ...] = tuple(range(BITS))
) -> Plan:
    """The partitioning of the bits and the thresholds of least expected cost."""
    sample = np.empty(0, np.uint64) if sample is None else sample
    p, strength = np.diag(both) / max(n, 1), correlation(n, both)
    best: tuple[float, Plan] | None = None
    for m in choices:
        groups = group_bits(strength, m, bits)
        # cost of threshold t in a partition: its signatures, and the pairs that meet in its buckets
        costs = [
            [0.0, *[ROW_COST * n * sum(comb(len(g), k) for k in range(t + 1)) + PAIR_COST * n * n / 2 * share for t, share in enumerate(expected_shares(sample, p, g, tau))]]
            for g in groups
        ]
        # least[u]: cost and thresholds of the partitions so far, whose t + 1 sum to u
        least: dict[int, tuple[float, tuple[int, ...]]] = {0: (0.0, ())}
        for cost in costs:
            least = {
                u: min((least[u - k][0] + cost[k], (*least[u - k][1], k - 1)) for k in range(u + 1) if u - k in least)
                for u in range(tau + 2)
            }
        total, thresholds = least[tau + 1]
        if best is None or total < best[0]:
            best = total, Plan(tuple(map(tuple, groups)), thresholds)
    assert best is not None
    return best[1]


# ---------------------------------------------------------------- probing


def signatures(fp: np.ndarray, how: Plan) -> Iterator[tuple[int, tuple[np.ndarray, np.ndarray]]]:
    """(k, (keys, own)): for each partition and each change of up to its threshold, the bucket keys of all fingerprints.

    own marks the bucket that a fingerprint's own bits name; in the others it
    only looks for those at home there.
    """
    fp = fp.view(np.uint64)
    for k, (bits, t) in enumerate(zip(how.groups, how.thresholds, strict=True)):
        value = np.zeros(len(fp), np.uint64)
        for place, bit in enumerate(bits):
            value |= ((fp >> np.uint64(bit)) & np.uint64(1)) << np.uint64(place)
        value |= np.uint64(k) << np.uint64(56)
        for changed in itertools.chain.from_iterable(itertools.combinations(range(len(bits)), c) for c in range(t + 1)):
            flip = np.uint64(sum(1 << c for c in changed))
            yield k, ((value ^ flip).view(np.int64), np.full(len(fp), not changed))


SIGNATURE = "key bigint, part bigint, shared bigint, fp bigint, own boolean"


def _signature_batches(fp: np.ndarray, how: Plan, base: np.ndarray, shared: int, own: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Rows of SIGNATURE: buckets within the buckets named by base, whose members share the bits of ``shared``."""
    for k, (keys, home) in signatures(fp, how):
        with np.errstate(over="ignore"):
            key = ((base.view(np.uint64) ^ (base.view(np.uint64) >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15) + keys.view(np.uint64)).view(np.int64)
        now = np.full(len(fp), shared | mask_of(how.groups[k]), np.uint64).view(np.int64)
        yield pa.RecordBatch.from_arrays(
            [pa.array(key), pa.array(np.full(len(fp), k)), pa.array(now), pa.array(fp), pa.array(home & own)], ["key", "part", "shared", "fp", "own"]
        )


def _spread_signatures(prints: DataFrame, how: Plan) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fp = np.asarray(batch.column(0)).astype(np.int64)
            for at in range(0, len(fp), 20_000):
                part = np.ascontiguousarray(fp[at : at + 20_000])
                yield from _signature_batches(part, how, np.zeros(len(part), np.int64), 0, np.ones(len(part), bool))

    return prints.mapInArrow(run, SIGNATURE)


def _spread_again(rows: DataFrame, plans: dict[int, Plan]) -> DataFrame:
    """Members of crowded buckets in buckets of their own, by bits they do not share; plans has a Plan for each mask of shared bits.

    Of a linked pair, one is at home in the outer bucket.  In the inner bucket
    that its other bits name it is at home too, and its partner looks there.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            key, shared, fp = (np.asarray(batch.column(k)).astype(np.int64) for k in range(3))
            own = batch.column(3).to_numpy(zero_copy_only=False).astype(bool)
            for mask in np.unique(shared).tolist():
                at = np.flatnonzero(shared == mask)
                for s in range(0, len(at), 20_000):
                    part = at[s : s + 20_000]
                    yield from _signature_batches(np.ascontiguousarray(fp[part]), plans[mask], key[part], mask & (2**64 - 1), own[part])

    return rows.select("key", "shared", "fp", "own").mapInArrow(run, SIGNATURE)


def tree_links(fp: np.ndarray, own: np.ndarray, tau: int) -> tuple[np.ndarray, np.ndarray]:
    """Links that connect all of a bucket's fingerprints that links connect: at most one less than there are.

    From each fingerprint not yet reached the search goes on to all unreached
    ones that differ in up to tau bits, which leave the rest at once.  A pair of
    which neither is at home here is left to the bucket in which one is.
    """
    fp = fp.view(np.uint64)
    order = np.argsort(~own, kind="stable")
    fp, own = fp[order], own[order]
    rest, rest_own = fp, own
    froms, tos = [], []
    while len(rest) > 1:
        todo = [(rest[0], rest_own[0])]
        rest, rest_own = rest[1:], rest_own[1:]
        while todo and len(rest):
            one, at_home = todo.pop()
            near = np.bitwise_count(rest ^ one) <= tau
            if near.any():
                got = rest[near]
                froms.append(np.full(len(got), one))
                tos.append(got)
                todo.extend(zip(got, rest_own[near], strict=True))
                rest, rest_own = rest[~near], rest_own[~near]
        if not rest_own.any():  # what is left only looked for those at home
            break
    if not froms:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    return np.concatenate(froms).view(np.int64), np.concatenate(tos).view(np.int64)


def _links_in_stream(tau: int):
    """Reads rows sorted by bucket; gives the links of each bucket.  Holds one bucket and one batch at a time."""

    def of(keys: np.ndarray, fp: np.ndarray, own: np.ndarray) -> Iterator[pa.RecordBatch]:
        cut = np.flatnonzero(keys[1:] != keys[:-1]) + 1
        starts, ends = np.append(0, cut), np.append(cut, len(keys))
        froms, tos = [], []
        several = ends - starts > 1
        for s, e in zip(starts[several].tolist(), ends[several].tolist(), strict=True):
            if e - s == 2:
                if (int(fp[s]) ^ int(fp[s + 1])) & (2**64 - 1) != 0 and ((int(fp[s]) ^ int(fp[s + 1])) & (2**64 - 1)).bit_count() <= tau:
                    froms.append(fp[s : s + 1])
                    tos.append(fp[s + 1 : e])
                continue
            a, b = tree_links(fp[s:e], own[s:e], tau)
            if len(a):
                froms.append(a)
                tos.append(b)
        if froms:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(froms)), pa.array(np.concatenate(tos))], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, fp, own = np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, bool)
        for batch in batches:
            if not batch.num_rows:
                continue
            keys = np.concatenate([keys, np.asarray(batch.column(0)).astype(np.int64)])
            fp = np.concatenate([fp, np.asarray(batch.column(1)).astype(np.int64)])
            own = np.concatenate([own, batch.column(2).to_numpy(zero_copy_only=False).astype(bool)])
            last = np.flatnonzero(keys != keys[-1])
            done = last[-1] + 1 if len(last) else 0  # the last bucket may go on in the next batch
            if done:
                yield from of(keys[:done], fp[:done], own[:done])
                keys, fp, own = keys[done:], fp[done:], own[done:]
        if len(keys):
            yield from of(keys, fp, own)

    return run


def _links_of(rows: DataFrame, tau: int) -> DataFrame:
    sorted_rows = rows.select("key", "fp", "own").repartition("key").sortWithinPartitions("key")
    return sorted_rows.mapInArrow(_links_in_stream(tau), "a bigint, b bigint")


def crowded(rows: DataFrame) -> DataFrame:
    """(key, shared) of buckets of over BLOCK fingerprints that have enough other bits to be dealt out by."""
    large = rows.groupBy("key", "shared").agg(F.count("*").alias("n"))
    return large.where((F.col("n") > BLOCK) & (BITS - F.bit_count("shared") >= LEAST_BITS)).select("key", "shared")


def near_links(prints: DataFrame, tau: int = 4, how: Plan | None = None) -> DataFrame:
    """(a, b): links between distinct fingerprints (column fp) that connect all that differ in up to tau bits.

    A bucket of over BLOCK fingerprints is not searched itself: its members are
    dealt out again, by a plan for the bits they do not share, until no bucket
    is that large.  Distinct fingerprints run out of bits to share, so this ends
    after a few rounds, and a round costs rows, not pairs, of the crowd.
    """
    n, both = bit_statistics(prints)
    sample = sampled(prints)
    rows = materialize(_spread_signatures(prints, how or plan(n, both, tau, sample=sample)), "simhash-signatures")
    out: list[DataFrame] = []
    while True:
        large = materialize(crowded(rows), "simhash-crowded")
        masks = [r["shared"] for r in large.select("shared").distinct().collect()]  # a mask for each partition of each plan so far
        if not masks:
            out.append(_links_of(rows, tau))
            break
        out.append(_links_of(rows.join(large, ["key", "shared"], "left_anti"), tau))
        plans = {}
        for mask in masks:
            free = tuple(b for b in range(BITS) if not mask >> b & 1)
            plans[mask] = plan(n, both, tau, tuple(m for m in (2, 3, 4, 5, 6) if len(free) // m >= 4), sample=sample, bits=free)
        rows = materialize(_spread_again(rows.join(large, ["key", "shared"], "left_semi"), plans), "simhash-signatures")
    return reduce(DataFrame.union, out)


def candidate_report(prints: DataFrame, tau: int = 4) -> DataFrame:
    """(part, bits, threshold, expected_pairs, actual_pairs): candidates foreseen and met, for each partition of the plan."""
    n, both = bit_statistics(prints)
    sample = sampled(prints)
    how = plan(n, both, tau, sample=sample)
    p = np.diag(both) / max(n, 1)
    foreseen = [
        (k, len(g), t, float(n * (n - 1) / 2 * expected_shares(sample, p, list(g), tau)[t])) for k, (g, t) in enumerate(zip(how.groups, how.thresholds, strict=True)) if t >= 0
    ]
    home = F.count_if("own").alias("home")
    met = _spread_signatures(prints, how).groupBy("part", "key").agg(home, F.count("*").alias("all"))
    # a pair that agrees meets once at home; one that differs meets in the home of either
    pairs = F.sum(F.expr("home * (home - 1) / 2 + home * (all - home) / 2")).cast("bigint").alias("actual_pairs")
    found = met.groupBy(F.col("part").cast("int").alias("part")).agg(pairs)
    told = prints.sparkSession.createDataFrame(foreseen, "part int, bits int, threshold int, expected_pairs double")
    return told.join(found, "part", "left").na.fill(0, ["actual_pairs"])


def near_duplicates(
    docs: DataFrame,
    *,
    id_col: str = "doc_id",
    text_col: str = "text",
    tau: int = 4,
    shingle: int = 4,
    seed: int = 42,
    keep: tuple[str, ...] = (),
) -> DataFrame:
    """(id, fp, part, component_id, and the columns of docs in ``keep``): a row for each row of docs.

    component_id is the least id that can be reached over links between
    fingerprints that differ in up to ``tau`` bits.  Equal fingerprints are one
    node, so copies cost a row each and never pairs; of a bucket's links those
    of a spanning forest are kept.

    Cases: null and empty texts have the fingerprint zero and link like any
    other.  Repeated rows give a row each.  A null id never names a component
    unless all of its members' ids are null.  Very long texts are read whole,
    their shingles counted in parts.  An empty table gives no rows.
    """
    rows = docs.select(F.col(id_col).alias("id"), fingerprints(whole_text(text_col), shingle, seed).alias("fp"), *keep)
    rows = materialize(rows, "simhash")
    nodes = materialize(rows.groupBy("fp").agg(F.min("id").alias("least")), "simhash-nodes")
    links = near_links(nodes.select("fp"), tau)
    parts = connected_components(links)
    head = nodes.join(parts, F.col("fp") == F.col("node"), "left").withColumn("part", F.coalesce("component", "fp"))
    least = head.groupBy("part").agg(F.min("least").alias("component_id"))
    named = head.join(least, "part").select(F.col("fp").alias("__fp"), "part", "component_id")
    return rows.join(named, F.col("fp") == F.col("__fp")).select("id", "fp", "part", "component_id", *keep)


def hex_fingerprint(fp: str = "fp") -> Column:
    return F.lower(F.lpad(F.hex(F.col(fp)), 16, "0"))


def keep_one_of_each(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """docs less all but one row of each component, that of least id; of rows that share it one, by a hash of their texts.

    Rows that repeat an id are told apart by their texts, so a component whose
    id another component has too loses nothing.  Of rows equal in both one stays.
    """
    rows = docs.select(F.col(id_col).alias("id"), text_tag(whole_text(text_col)).alias("tag"), whole_text(text_col).alias("text"))
    found = near_duplicates(rows, id_col="id", text_col="text", keep=("tag",), **how)
    return one_of_each(docs, found.select("id", "tag", F.col("part")), id_col, text_col)
