"""Exact Jaccard self-join of shingle sets by Voronoi regions of pivots, reported as connected components.

Documents with equal sets collapse to one. Two different sets link when their Jaccard similarity is at least ``need`` percent
(90 and three-word shingles unless told otherwise).

Nearly all pairs of documents have distances close to 1, where every triangle-inequality window holds every document. So an
exact filter goes first. In one fixed order of all shingles, a set that has a link shares more of its first ones, its head,
with the other set than it may lack of it; sets whose heads hold too few shingles that occur in other heads have no link and
leave. Very common shingles, listed from a bounded sample of documents, come last in the order; the list changes how many
sets stay, never the result. Each set that stays is cut by hash ranges so that more of its parts hold elements than a link may
touch; linked sets then agree in a whole part, and sets that share parts are a family.

Families are joined as a metric space. Pivots of a region give every set its Voronoi cell; a set is also copied to the cells
whose pivot is within twice the radius of its nearest one, so that by the triangle inequality every linked pair meets in a
cell; cells are divided again by pivots of their own until few sets are left, which are compared. Sets within the radius of a
pivot are linked to it at once, and sets known to be of one component are not compared with each other. A family too large
for one task is first divided so by the cluster, then inside the tasks; a cell that windows no longer shrink is dealt out as
blocks in which the sets of its largest known component meet all others, but not each other.

Defined results: texts without words, or null, link with nothing and are their own component; repeated rows and equal
sets are one component; null ids count as absent in the least id (null if no other); ids that occur with several texts are
told apart by text; an empty table gives no rows; columns other than doc_id and text are not read. Sets are known by two
independent 64-bit numbers and shingles by one.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from math import isqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from .common import join_small, materialize, pack, slices
from .components import components
from .shingles import mix, set_name, shingle_sets

_U = np.uint64
#: Usual similarity of a link, as a fraction, and words of a shingle.
NEED, OF = 90, 100
K = 3
#: A head holds one more than the shingles that a linked set may lack, and beyond that one in so many of the set's.
SPARE = 10
#: Documents of the sample that common shingles are listed from, how many of them hold a common one, and the list's length.
SAMPLE_DOCS, COMMON, COMMON_LIST = 20_000, 6, 100_000
#: Pairs of shingles and sets that a task combines before it sends them.
WINDOW = 2_000_000
#: A region joined in one task holds at most so many sets and fingerprints.
REGION_SETS, REGION_ENTRIES = 1024, 2_000_000
PIVOTS = 8
#: Regions of at most so many sets are compared pair by pair.
LEAF = 2
#: A division by pivots stays if it leaves at most this share of the comparisons within regions.
WORTH = 0.7
#: Pivots of at most so many bytes are broadcast; more are joined by region.
PIVOT_BYTES = 16_000_000


def lacking(n: int, need: int = NEED) -> int:
    """Elements of a set of n that a linked set may lack at most."""
    return (OF - need) * n // OF


def head_size(n: int, need: int = NEED) -> int:
    return min(n, lacking(n, need) + 1 + n // SPARE)


def head(s: np.ndarray, common: np.ndarray, need: int = NEED) -> np.ndarray:
    """The first shingles of a set: those that aren't common, by fingerprint, then common ones.

    If a linked set lacks m of a set's shingles, the j-th one that both share is at most the (j + m)-th of the set; so both
    heads hold at least the head's size less m of the shared ones.
    """
    size = head_size(len(s), need)
    if not len(common) or not len(s):
        return s[:size]
    at = np.minimum(np.searchsorted(common, s), len(common) - 1)
    late = common[at] == s
    return np.concatenate([s[~late], s[late]])[:size]


def least_shared(n: int, need: int = NEED) -> int:
    """Shingles that the heads of a set of n and of a set linked with it have in common at least: what the smaller one's holds for sure."""
    least = -(-n * need // OF)
    return head_size(least, need) - lacking(least, need)


def _least_shared(size: Column, need: int) -> Column:
    least = F.ceil(size * F.lit(need) / F.lit(OF))
    lost = F.floor(least * F.lit(OF - need) / F.lit(OF))
    return F.least(least, lost + 1 + F.floor(least / F.lit(SPARE))) - lost


def most_difference(total: int, need: int = NEED) -> int:
    """Largest symmetric difference of linked sets whose sizes sum to ``total``."""
    return (OF - need) * total // (OF + need)


@lru_cache
def _bounds(top: int, need: int) -> np.ndarray:
    """Lower bounds of size classes beyond ``top`` such that linked sets are in the same or in neighbouring classes."""
    bounds = [1]
    while len(bounds) < 3 or bounds[-3] <= top:
        bounds.append(max(bounds[-1] + 1, (bounds[-1] - 1) * OF // need + 1))
    return np.array(bounds)


@lru_cache(maxsize=None)
def _parts(low: int, top: int, need: int) -> int:
    """Parts for sets of low to top elements: more than a link may touch, and enough that a set seldom has too few with elements."""
    m = most_difference(top + top * OF // need, need) + 1
    if m == 1:
        return m

    def seldom_short(n: int) -> bool:
        empty = np.exp(-n / m)
        deviation = np.sqrt(m * empty * (1 - (1 + n / m) * empty))
        return m * (1 - empty) - 2 * deviation > most_difference(n + n * OF // need, need)

    while not (seldom_short(low) and seldom_short(top)) and m < 2 * top:
        m += max(1, m // 64)
    return m


def part_keys(s: np.ndarray, common: np.ndarray, need: int = NEED) -> np.ndarray:
    """Keys of the parts of a set: for its size class, and for the class below, as the larger of a pair.

    Parts without elements give no key. A set with more parts that hold elements than a link of its may touch agrees in one
    of them with each linked set; a set with fewer is cut again with another hash until it has. So of two linked sets, the
    one that stops first has enough parts in a cut that both have made. Of the keys of a cut the first ones suffice, one more
    than the touched, in any order that goes by a part's elements alone (here parts of common shingles only come last, others
    by key): the first key that two linked sets share has only touched ones before it in either.
    """
    out = []
    bounds = _bounds(1 << len(s).bit_length(), need)
    own = int(np.searchsorted(bounds, len(s), "right")) - 1
    rare = np.ones(len(s), bool)
    if len(common) and len(s):
        rare = common[np.minimum(np.searchsorted(common, s), len(common) - 1)] != s
    with np.errstate(over="ignore"):
        value = mix(s + _U(0x8EBC6AF09C88C6E3))
        for c, partner in ((own, len(s) * OF // need), (own - 1, int(bounds[own]) - 1)):
            if c < 0 or (m := _parts(int(bounds[c]), int(bounds[c + 1]) - 1, need)) == 1:
                continue
            touched = most_difference(len(s) + partner, need)
            for salt in range(64):
                h, v, r = s, value, rare
                if salt:
                    h = mix(s + _U(salt) * _U(0xC2B2AE3D27D4EB4F))
                    order = np.argsort(h)
                    h, v, r = h[order], value[order], rare[order]
                ends = np.cumsum(np.bincount(((h >> _U(32)) * _U(m) >> _U(32)).astype(np.int64), minlength=m))
                sums = np.concatenate([np.zeros(1, _U), np.cumsum(v)])
                rares = np.concatenate([[0], np.cumsum(r)])
                starts = np.concatenate([[0], ends[:-1]])
                full = np.flatnonzero(ends > starts)
                found = mix(sums[ends[full]] - sums[starts[full]] + mix(full.astype(_U) + _U(c << 40 | salt << 32)))
                late = rares[ends[full]] == rares[starts[full]]
                out.append(found[np.lexsort((found, late))[: touched + 1]] if len(found) > touched + 1 else found)
                if len(full) > touched:
                    break
    return np.concatenate(out).view(np.int64) if out else np.zeros(0, np.int64)


def _names(sets: list[np.ndarray]) -> tuple[pa.Array, pa.Array]:
    """(set_id, name): the first of the two numbers of a set, and both as 16 bytes."""
    both = np.array([set_name(s) for s in sets], np.int64).reshape(-1, 2)
    return pa.array(both[:, 0]), pa.array([x.tobytes() for x in both], pa.binary())


def _summaries(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        sets = shingle_sets(batch.column(1).cast(pa.binary()).to_pylist(), k)
        columns = [batch.column(0), batch.column(2), pa.array([len(s) for s in sets], pa.int64()), *_names(sets)]
        yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "text_key", "n_shingles", "set_id", "name"])


# ---------------------------------------------------------------- heads


def _common(texts: DataFrame, n: int, k: int) -> np.ndarray:
    """Sorted fingerprints of at most COMMON_LIST shingles of the most documents of a sample of about SAMPLE_DOCS."""

    def held(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            sets = shingle_sets(batch.column(0).cast(pa.binary()).to_pylist(), k)
            items, counts = np.unique(np.concatenate([np.zeros(0, _U), *sets]), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(items.view(np.int64)), pa.array(counts)], names=["item", "n"])

    some = texts.where(F.pmod("text_key", F.lit(max(1, n // SAMPLE_DOCS))) == 0).dropDuplicates(["text_key"]).select("text")
    counts = some.mapInArrow(held, "item long, n long").groupBy("item").agg(F.sum("n").alias("n")).where(F.col("n") >= COMMON)
    rows = counts.orderBy(F.col("n").desc(), "item").limit(COMMON_LIST).toArrow()
    return np.sort(rows["item"].to_numpy().view(_U))


def _grouped(items: np.ndarray, owners: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Distinct pairs sorted by item, and for each item its first place and its number of pairs."""
    order = np.lexsort((owners, items))
    items, owners = items[order], owners[order]
    new = np.ones(len(items), bool)
    new[1:] = (items[1:] != items[:-1]) | (owners[1:] != owners[:-1])
    items, owners = items[new], owners[new]
    begin = np.flatnonzero(np.concatenate([[True], items[1:] != items[:-1]])[: len(items)])
    return items, owners, begin, np.diff(np.append(begin, len(items)))


def _windows(pairs: Iterator[tuple[np.ndarray, np.ndarray]], size: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    items, owners, held = [], [], 0
    for i, o in pairs:
        items.append(i)
        owners.append(o)
        held += len(i)
        if held >= size:
            yield np.concatenate(items), np.concatenate(owners)
            items, owners, held = [], [], 0
    if held:
        yield np.concatenate(items), np.concatenate(owners)


def _heads(batches: Iterator[pa.RecordBatch], k: int, need: int, common: np.ndarray, window: int) -> Iterator[pa.RecordBatch]:
    """(item, set_id, n): a shingle of a head and a set that holds it, n 0 if no other set of the window does and -1 if some do; or,
    for n above 0, how many shingles of the set's head other sets of the window hold, under any item."""
    seen: set[tuple[int, int]] = set()  # equal sets of a task send their heads once

    def pairs() -> Iterator[tuple[np.ndarray, np.ndarray]]:
        for batch in slices(batches):
            for s in shingle_sets(batch.column(0).cast(pa.binary()).to_pylist(), k):
                if len(s) and (name := set_name(s)) not in seen:
                    seen.add(name)
                    own = head(s, common, need).view(np.int64)
                    yield own, np.full(len(own), name[0], np.int64)

    for items, owners, begin, n in map(lambda w: _grouped(*w), _windows(pairs(), window)):
        met, times = np.unique(owners[np.repeat(n > 1, n)], return_counts=True)
        columns = [np.concatenate([items[begin], met]), np.concatenate([owners[begin], met]), np.concatenate([np.where(n > 1, -1, 0), times])]
        yield pa.RecordBatch.from_arrays([*map(pa.array, columns[:2]), pa.array(columns[2], pa.int32())], names=["item", "set_id", "n"])


def _tallies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(set_id, n): from rows sorted by item, for how many of them a set was alone in its window but isn't alone in all."""

    def found(items: np.ndarray, owners: np.ndarray, n: np.ndarray) -> pa.RecordBatch:
        passed = n > 0
        pairs, _, begin, held = _grouped(items[~passed], owners[~passed])
        alone = np.unique(np.stack([items[n == 0], owners[n == 0]]), axis=1) if (n == 0).any() else np.zeros((2, 0), np.int64)
        shared = pairs[begin][held > 1]
        hit = np.isin(alone[0], shared)
        ids, times = np.unique(alone[1][hit], return_counts=True)
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate([ids, owners[passed]])), pa.array(np.concatenate([times, n[passed].astype(np.int64)]))], names=["set_id", "n"])

    rest = [np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int32)]
    for batch in batches:
        columns = [np.concatenate([r, batch.column(i).to_numpy()]) for i, r in enumerate(rest)]
        if not len(columns[0]):
            continue
        cut = int(np.searchsorted(columns[0], columns[0][-1], "left"))  # the last item may go on
        rest = [c[cut:] for c in columns]
        if cut:
            yield found(*[c[:cut] for c in columns])
    if len(rest[0]):
        yield found(*rest)


def _ties(batches: Iterator[pa.RecordBatch], need: int, common: np.ndarray, window: int) -> Iterator[pa.RecordBatch]:
    """(item, set_id): each part key of a window with the first set that has it, and pairs of sets that share one under an item of their own."""

    def pairs() -> Iterator[tuple[np.ndarray, np.ndarray]]:
        for batch in slices(batches):
            for i, x in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                own = part_keys(np.frombuffer(x, _U), common, need)
                yield own, np.full(len(own), i, np.int64)

    for items, owners, begin, n in map(lambda w: _grouped(*w), _windows(pairs(), window)):
        first = np.repeat(owners[begin], n)
        tied = np.unique(np.stack([owners, first])[:, owners != first], axis=1)
        key = mix(tied[0].view(_U) ^ mix(tied[1].view(_U))).view(np.int64)
        yield pa.RecordBatch.from_arrays(
            [pa.array(np.concatenate([items[begin], key, key])), pa.array(np.concatenate([owners[begin], tied[0], tied[1]]))], names=["item", "set_id"]
        )


def _edges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by item; each set is tied to the first one of its item."""
    last, held = None, 0
    for batch in batches:
        if not batch.num_rows:
            continue
        keys, sets = (batch.column(c).to_numpy() for c in range(2))
        new = np.concatenate([[last is None or keys[0] != last], keys[1:] != keys[:-1]])
        begin = np.flatnonzero(new)
        first = np.concatenate([[held], sets[begin]])[np.cumsum(new)]
        last, held = keys[-1], first[-1]
        tied = np.flatnonzero(sets != first)
        yield pa.RecordBatch.from_arrays([pa.array(sets[tied]), pa.array(first[tied])], names=["u", "v"])


def _whole_sets(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        sets = shingle_sets(batch.column(0).cast(pa.binary()).to_pylist(), k)
        ids, names = _names(sets)
        columns = [ids, pa.array([s.tobytes() for s in sets], pa.binary()), names, pa.array([len(s) for s in sets], pa.int64())]
        yield pa.RecordBatch.from_arrays(columns, names=["set_id", "items", "name", "n"])


# ---------------------------------------------------------------- regions in one task


class _Region:
    """Sets of a region with their postings; ``label`` has one number for all sets known to be of one component."""

    def __init__(self, sets: list[np.ndarray], label: np.ndarray, need: int):
        self.need, self.label = need, label
        self.size = np.array([len(s) for s in sets])
        _, self.code = np.unique(np.concatenate(sets), return_inverse=True)
        owner = np.repeat(np.arange(len(sets)), self.size)
        self.posting = owner[np.argsort(self.code, kind="stable")]
        self.first = np.concatenate([[0], np.cumsum(np.bincount(self.code))])
        self.begin = np.concatenate([[0], np.cumsum(self.size)])
        self.compared = self.divided = 0

    def common(self, i: int, others: np.ndarray) -> np.ndarray:
        """Shingles that set i shares with each of the others."""
        own = self.code[self.begin[i] : self.begin[i + 1]]
        if len(others) <= 8:
            return np.array([np.isin(own, self.code[self.begin[j] : self.begin[j + 1]], assume_unique=True).sum() for j in others], np.int64)
        return np.bincount(np.concatenate([self.posting[self.first[c] : self.first[c + 1]] for c in own]), minlength=len(self.size))[others]

    def measure(self, i: int, others: np.ndarray) -> np.ndarray:
        """Distances of set i to the others; linked ones join its component."""
        common = self.common(i, others)
        union = self.size[others] + self.size[i] - common
        self.compared += len(others)
        for j in others[common * OF >= union * self.need]:
            low, high = sorted((self.label[i], self.label[j]))
            if low != high:
                self.label[self.label == high] = low
        return 1 - common / union

    def compare(self, members: np.ndarray, known: list[np.ndarray]) -> None:
        """Each with each, but for pairs of one component, of sizes too different, or outside the windows of ``known`` distances."""
        members = members[np.argsort(self.size[members], kind="stable")]
        for at, i in enumerate(members):
            stop = int(np.searchsorted(self.size[members], self.size[i] * OF // self.need, "right"))
            others = members[at + 1 : stop]
            others = others[self.label[others] != self.label[i]]
            for d in known:
                others = others[np.abs(d[others] - d[i]) <= 1 - self.need / OF + 1e-9]
            if len(others):
                self.measure(i, others)

    def join(self, members: np.ndarray) -> None:
        """All links among the members: cells of pivots with windows, each divided in turn."""
        if len(np.unique(self.label[members])) < 2:
            return
        if len(members) <= LEAF:
            return self.compare(members, [])
        self.divided += 1
        # Pivots far from each other: each next one is the set farthest from those before.
        far, pivot = [], int(members[0])
        while len(far) < max(PIVOTS, 2 * isqrt(len(members))):
            d = np.full(len(self.size), np.inf)
            d[members] = self.measure(pivot, members)
            far.append(d)
            nearest = np.minimum.reduce(far)
            pivot = int(members[np.argmax(nearest[members])])
            if nearest[pivot] <= 1 - self.need / OF:
                break
        reach = nearest[members] + 2 * (1 - self.need / OF) + 1e-9
        cells = [members[d[members] <= reach] for d in far]
        if sum(len(c) ** 2 for c in cells) > WORTH * len(members) ** 2:
            return self.compare(members, far)
        for cell in cells:
            self.join(cell)


def join_region(names: list[bytes], sets: list[np.ndarray], known: list[bytes] | None = None, need: int = NEED) -> tuple[list[bytes], int, int]:
    """(the least name of each set's component, divided regions, distances taken); sets with equal ``known`` are of one component."""
    _, label = np.unique(np.array(known or names, "S16"), return_inverse=True)
    region = _Region(sets, label.copy(), need)
    region.join(np.lexsort((np.array(names, "S16"), region.size)))
    least: dict[int, bytes] = {}
    for name, at in zip(names, region.label.tolist()):
        least[at] = min(name, least.get(at, name))
    return [least[at] for at in region.label.tolist()], region.divided, region.compared


def _join_regions(batches: Iterator[pa.RecordBatch], need: int) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by region; one region is held at a time."""

    def joined(held: list[tuple]) -> pa.RecordBatch:
        held = list({name: (name, items, label) for name, items, label in held}.values())
        names, items, labels = zip(*held)
        roots = join_region(list(names), [np.frombuffer(x, _U) for x in items], list(labels), need)[0] if len(held) > 1 else names
        linked = [(n, r) for n, r in zip(names, roots) if n != r]
        return pa.RecordBatch.from_arrays([pa.array([x[i] for x in linked], pa.binary()) for i in (0, 1)], names=["u", "v"])

    region, held = None, []
    for batch in slices(batches):
        for r, *row in zip(*(batch.column(c).to_pylist() for c in range(4))):
            if r != region:
                if held:
                    yield joined(held)
                region, held = r, []
            held.append(row)
    if held:
        yield joined(held)


# ---------------------------------------------------------------- regions too large for one task


def _oversize(rows: DataFrame, max_sets: int, max_entries: int) -> DataFrame:
    sizes = rows.groupBy("region").agg(F.count(F.lit(1)).alias("held"), F.sum("n").alias("entries"))
    return sizes.where((F.col("held") > max_sets) | (F.col("entries") > max_entries))


def _voronoi(rows: DataFrame, level: int, pivots: int, need: int) -> DataFrame:
    """The rows in the cell of their nearest pivot and of the pivots within its window; a set within the radius of the cell's pivot takes its label."""
    free = F.col("label") == F.col("name")  # pivots are sets of no known component first
    slot = F.pmod(F.xxhash64("name", F.lit(level)), F.lit(pivots))
    chosen = rows.groupBy("region", slot.alias("slot")).agg(F.min(F.struct((~free).alias("late"), F.col("name").alias("name"))).alias("p"))
    centres = rows.join(chosen.select("region", F.col("p.name").alias("name")), ["region", "name"], "left_semi").dropDuplicates(["region", "name"])
    centres = materialize(centres.groupBy("region").agg(F.sort_array(F.collect_list(F.struct("name", "items"))).alias("centres"), F.sum("n").alias("held")))  # at most ``pivots`` sets a region
    size = (centres.agg(F.sum("held")).first()[0] or 0) * 8
    centres = centres.drop("held")
    joined = rows.join(F.broadcast(centres) if size <= PIVOT_BYTES else centres, "region")
    columns = rows.columns

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 64):
            take, regions, labels = [], [], []
            for at, (region, items, label, own) in enumerate(zip(*(batch.column(c).to_pylist() for c in ("region", "items", "label", "centres")))):
                s = np.frombuffer(items, _U)
                far = []
                for c in own:
                    p = np.frombuffer(c["items"], _U)
                    common = int(np.isin(s, p, assume_unique=True).sum())
                    far.append((1 - common / (len(s) + len(p) - common), common * OF >= (len(s) + len(p) - common) * need, c["name"]))
                reach = min(d for d, _, _ in far) + 2 * (1 - need / OF) + 1e-9
                for d, linked, name in far:
                    if d <= reach:
                        take.append(at)
                        regions.append(f"{region}/{name.hex()}")
                        labels.append(name if linked else label)
            rest = batch.select(columns).take(pa.array(take, pa.int64()))
            yield pa.RecordBatch.from_arrays(
                [{"region": pa.array(regions, pa.string()), "label": pa.array(labels, pa.binary())}.get(c, rest.column(c)) for c in columns], names=columns
            )

    return joined.select(*columns, "centres").mapInArrow(assign, rows.schema)


def _counted(rows: DataFrame) -> DataFrame:
    """(region, held, entries, main, kept): sets and fingerprints of a region, its most frequent label and that label's sets."""
    by_label = rows.groupBy("region", "label").agg(F.count(F.lit(1)).alias("c"), F.sum("n").alias("e"))
    most = F.max(F.struct("c", "label"))
    regions = by_label.groupBy("region").agg(F.sum("c").alias("held"), F.sum("e").alias("entries"), F.sum(F.col("c") * F.col("c")).alias("known"), most.alias("m"))
    return regions.select("region", "held", "entries", "known", F.col("m.label").alias("main"), F.col("m.c").alias("kept"))


def _comparisons(rows: DataFrame) -> float:
    """Pairs of sets in a region that aren't known to be of one component."""
    return _counted(rows).agg(F.sum(F.col("held").cast("double") * F.col("held") - F.col("known"))).first()[0] or 0.0


def _blocks(rows: DataFrame, max_sets: int, max_entries: int) -> DataFrame:
    """Regions within the limits but for sets that are larger than half a region by themselves: blocks of the sets outside the
    region's main component in pairs, and each block of the main component's with each of theirs."""
    counted = rows.join(_counted(rows), "region")
    blocks = lambda share: F.greatest(F.lit(1), F.ceil(share * F.greatest(F.col("held") / (max_sets * 0.4), F.col("entries") / (max_entries * 0.4)))).cast("int")
    inner = F.col("label") == F.col("main")
    counted = counted.withColumn("n_main", blocks(F.col("kept") / F.col("held"))).withColumn("n_rest", blocks(1 - F.col("kept") / F.col("held")))
    own = F.pmod(F.xxhash64("name", F.lit(99)), F.when(inner, F.col("n_main")).otherwise(F.col("n_rest"))).cast("string")
    name = lambda kind, i: F.concat(F.lit(kind), i.cast("string"))
    rest = F.transform(F.sequence(F.lit(0), F.col("n_rest") - 1), lambda i: name("r", i))
    main = F.transform(F.sequence(F.lit(0), F.col("n_main") - 1), lambda i: name("m", i))
    me = F.concat(F.when(inner, F.lit("m")).otherwise(F.lit("r")), own)
    met = F.when(inner, rest).otherwise(F.concat(rest, main))
    pairs = counted.withColumn("me", me).withColumn("other", F.explode(met))
    region = F.concat_ws("/", "region", F.least("me", "other"), F.greatest("me", "other"))
    return pairs.select(*[region.alias("region") if c == "region" else c for c in rows.columns])


def divide(
    rows: DataFrame, max_sets: int = REGION_SETS, max_entries: int = REGION_ENTRIES, pivots: int = PIVOTS, levels: int = 8, need: int = NEED
) -> tuple[DataFrame, list[DataFrame]]:
    """(rows, links): rows (region, name, items, label, n) in regions that one task can join, and tables of links found on the way.

    Linked sets meet in at least one region or are of one component by the links.
    """
    done, links = None, []
    for level in range(levels + 1):
        large = materialize(_oversize(rows, max_sets, max_entries)).select("region")
        if large.isEmpty():
            break
        small = join_small(rows, large, "region", "left_anti")
        done = small if done is None else done.unionByName(small)
        rest = materialize(join_small(rows, large, "region", "left_semi"))
        if level == levels:
            rows = _blocks(rest, max_sets, max_entries)
            break
        split = materialize(_voronoi(rest, level, pivots, need))
        links.append(split.where("label <> name").select(F.col("name").alias("u"), F.col("label").alias("v")))
        settled = materialize(split.groupBy("region").agg(F.min("label").alias("a"), F.max("label").alias("b")).where("a = b").select("region"))
        rows = materialize(join_small(split, settled, "region", "left_anti"))
        if _comparisons(rows) > WORTH * _comparisons(rest):
            rows = _blocks(rows if rows.count() <= 2 * rest.count() else rest, max_sets, max_entries)
            break
    return (rows if done is None else done.unionByName(rows)), links


# ---------------------------------------------------------------- the whole join


def _id_key(*columns: str):
    """A join key in which nulls are equal."""
    return F.struct(*[F.col(c).alias(f"k{i}") for i, c in enumerate(columns)])


def families(docs: DataFrame, k: int = K, need: int = NEED, window: int = WINDOW) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(rows, owners, sets): every document's set; one document for each set; and (region, name, items, label, n) of the families."""
    texts = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.col("text").cast("string").alias("text"),
        F.xxhash64(F.col("text").cast("string")).alias("text_key"),
    )
    rows = materialize(texts.mapInArrow(lambda b: _summaries(b, k), "doc_id long, text_key long, n_shingles long, set_id long, name binary"))
    first = F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "text_key")).alias("owner")
    owners = materialize(rows.where("n_shingles > 0").groupBy("name").agg(first, F.first("set_id").alias("set_id"), F.first("n_shingles").alias("n_shingles")))
    common = _common(texts, rows.count(), k)

    # computed from the texts again: stored heads would take as much disk as the texts
    heads = texts.select("text").mapInArrow(lambda b: _heads(b, k, need, common, window), "item long, set_id long, n int").repartition("item")
    shared = heads.sortWithinPartitions("item").mapInArrow(_tallies, "set_id long, n long").groupBy("set_id").agg(F.sum("n").alias("shared"))
    wanted = owners.join(shared, "set_id").where(F.col("shared") >= _least_shared(F.col("n_shingles"), need))
    wanted = materialize(wanted.select("owner.doc_id", "owner.text_key").select(_id_key("doc_id", "text_key").alias("id_key")))
    active = join_small(texts.withColumn("id_key", _id_key("doc_id", "text_key")), wanted, "id_key", "left_semi").dropDuplicates(["id_key"])
    sets = materialize(active.select("text").mapInArrow(lambda b: _whole_sets(b, k), "set_id long, items binary, name binary, n long"))

    ties = sets.select("set_id", "items").mapInArrow(lambda b: _ties(b, need, common, window), "item long, set_id long").repartition("item")
    found = components(ties.sortWithinPartitions("item").mapInArrow(_edges, "u long, v long"))
    region = found.select(F.col("node").alias("set_id"), F.col("root").cast("string").alias("region"))
    held = join_small(sets, region, "set_id", "inner").select("region", "name", "items", F.col("name").alias("label"), "n")
    return rows, owners, materialize(held)


def _labelled(docs: DataFrame, k: int = K, need: int = NEED, window: int = WINDOW, **limits) -> DataFrame:
    """(doc_id, text_key, n_shingles, name, root, component_id): one row per document; text_key is a hash of the text."""
    rows, owners, held = families(docs, k, need, window)
    regions, links = divide(held, need=need, **limits)
    placed = regions.repartition("region").sortWithinPartitions("region").select("region", "name", "items", "label")
    found = placed.mapInArrow(lambda b: _join_regions(b, need), "u binary, v binary")
    for more in links:
        found = found.unionByName(more)
    roots = components(found)

    merged = owners.join(roots.withColumnRenamed("node", "name"), "name", "left").withColumn("root", F.coalesce("root", "name"))
    least = merged.groupBy("root").agg(F.min("owner.doc_id").alias("component_id"))
    label = materialize(merged.join(least, "root").select("name", "root", "component_id"))
    return (
        rows.join(label, "name", "left")
        .withColumn("component_id", F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id")))
    )


def classes(docs: DataFrame, k: int = K, need: int = NEED, **limits) -> DataFrame:
    """(doc_id, n_shingles, component_id): one row per document; links at ``need`` percent of k-word shingles."""
    return _labelled(docs, k, need, **limits).select("doc_id", "n_shingles", "component_id")


def deduplicate(docs: DataFrame, k: int = K, need: int = NEED, **limits) -> DataFrame:
    """One document of each component with all its columns: the one of least id, and of least text hash should ids repeat.

    Texts without words link with nothing, so all of them stay.
    """
    found = materialize(_labelled(docs, k, need, **limits).where("n_shingles > 0").withColumn("id_key", _id_key("doc_id", "text_key")))
    first = F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "text_key")).alias("keeper")
    keepers = found.groupBy("root").agg(first).select(_id_key("keeper.doc_id", "keeper.text_key").alias("id_key"))
    dropped = materialize(found.join(keepers, "id_key", "left_anti").select("id_key").distinct())
    key = F.struct(F.col("doc_id").cast("long").alias("k0"), F.xxhash64(F.col("text").cast("string")).alias("k1"))
    keyed = docs.select(pack(docs), key.alias("id_key"))
    kept = join_small(keyed, dropped, "id_key", "left_anti")
    again = materialize(found.join(keepers, "id_key", "left_semi").groupBy("id_key").count().where("count > 1").select("id_key"))
    if not again.isEmpty():  # the same row several times
        once = join_small(kept, again, "id_key", "left_semi").dropDuplicates(["id_key"])
        kept = join_small(kept, again, "id_key", "left_anti").unionByName(once)
    return kept.select("row.*")
