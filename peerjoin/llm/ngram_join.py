"""Near-duplicate texts: an exact Jaccard self-join on word shingles, by prefixes of groups.

Two texts link when the Jaccard similarity of their sets of distinct five-word shingles is 0.8 or more. Under one global
order of shingles, linked sets of size n share a shingle among the first n - ceil(0.8 n) + 1 of each. Any order is exact;
a good one puts common shingles last. The steps:

1. Frequent shingles. Every shingle of every text is counted in fingerprint space (tasks send 3-byte fingerprints to the
   part of their range, which counts them in an array of fixed size). Those held by over FREQUENT texts go to the end of the
   order; what is broadcast is a table of MOST_FREQUENT fingerprints at most, the commonest first. The order is (frequent, hash).
2. Groups. Texts with the same set share a 128-bit set key; texts with the same size and prefix share a group key. Only
   groups meet in the join, so any number of copies costs one entry.
3. Group pairs. Prefix entries meet by shingle. In a short run every pair of fitting sizes is counted with the places of
   its last common shingle; summed over shingles, a pair stays if count + the rest of either set can reach the overlap
   that 0.8 asks for, and if count + either suffix can. In a long run (over LONG_RUN groups) neighbours in order of size
   are linked instead, which keeps every fitting pair in one candidate family at a cost linear in the run.
4. Expansion and verification. Group pairs are joined to families and these expanded into their distinct sets, dealt into
   blocks. Two blocks are a tile, which compares its sets in full, exactly, and returns a spanning forest of the links
   found. A family of one block is one tile. In a larger one each block is compared with itself and with the first one
   (linear in the family); what these links leave apart is dealt anew, and only blocks of different parts are compared.
5. Components of the links, contracted inside tasks; copies follow their set.

Defined cases: texts without a word (null, empty, white space) have no shingles and link with nothing; with fewer than
five words the whole sequence is one shingle. A-Z are lower-cased, nothing else. Repeated rows are copies; rows with a
null doc_id are given back with component null; rows that share a doc_id count as one document. Columns other than doc_id
and text are ignored, whatever their names. An empty table gives no rows. Very long texts are taken whole. Shingles are
64-bit hashes of whole words (each byte mixed in by non-linear steps); sets are compared by these.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import doc_text, forget, lean, lower_ascii, mix64, partitions, spare_name, span_hashes, table, text_bytes, text_slices, word_bounds, written
from .components import components

WORDS = 5
FREQUENT = 16
MOST_FREQUENT = 1 << 20
LONG_RUN = 64
#: Sets, and shingles of sets, that a block holds on average; parts of a range that a task takes one after the other.
BLOCK, BLOCK_SHINGLES, LOTS = 128, 1 << 18, 8
#: Bytes of text that a task hashes at once, and shingles or prefix entries that it gathers before it sends them.
SLICE, MOST_HELD, MOST_ENTRIES = 1 << 20, 500_000, 300_000
#: Ids of sets to verify that may be broadcast to the scan of their texts; more of them meet it in a join.
MOST_BROADCAST_IDS = 2_000_000
_K1, _K2 = np.uint64(0x9FB21C651E98DF25), np.uint64(0xD6E8FEB86659FD93)


def shingle_sets(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each text in a row, and the offsets of each text's."""
    data, offsets = text_bytes(column)
    data = lower_ascii(data)
    begins, ends, rows = word_bounds(data, offsets)
    n_texts = len(offsets) - 1
    words = span_hashes(data, begins, ends)
    n_words = np.bincount(rows, minlength=n_texts)
    firsts = np.cumsum(n_words) - n_words
    size = np.where(n_words >= WORDS, n_words - WORDS + 1, (n_words > 0).astype(np.int64))
    full = max(0, len(words) - WORDS + 1)
    h = words[:full].copy()
    for k in range(1, WORDS):
        h = h * _K1 + words[k : k + full]
    long_ = np.repeat(n_words >= WORDS, n_words)
    tail = np.repeat(firsts + n_words - WORDS, n_words)
    valid = long_ & (np.arange(len(words)) <= tail)
    flat = mix64(h[valid[:full]])
    ends_of = np.cumsum(size)
    out = np.empty(int(size.sum()), np.uint64)
    place = np.repeat(n_words >= WORDS, size)
    out[place] = flat
    for i in np.flatnonzero((n_words > 0) & (n_words < WORDS)).tolist():
        key = np.uint64(n_words[i])
        for w in words[firsts[i] : firsts[i] + n_words[i]].tolist():
            key = np.uint64((int(key) * int(_K2) + w) & 0xFFFFFFFFFFFFFFFF)
        out[ends_of[i] - 1] = mix64(np.array([key], np.uint64))[0]
    for a, b in zip((ends_of - size).tolist(), ends_of.tolist()):
        out[a:b].sort()
    row = np.repeat(np.arange(n_texts), size)
    fresh = np.ones(len(out), bool)
    fresh[1:] = (out[1:] != out[:-1]) | (row[1:] != row[:-1])
    counts = np.bincount(row[fresh], minlength=n_texts)
    return out[fresh], np.r_[0, np.cumsum(counts)]


def prefix_length(n: np.ndarray) -> np.ndarray:
    return np.where(n > 0, n - (4 * n + 4) // 5 + 1, 0)


def needed_overlap(a, b):
    """Least intersection size at which sets of a and b shingles link: ceil(4 (a + b) / 9)."""
    return (4 * (a + b) + 8) // 9


def fingerprints(h: np.ndarray, parts: int) -> tuple[np.ndarray, np.ndarray]:
    return ((h >> np.uint64(32)) % np.uint64(parts)).astype(np.int32), (h & np.uint64(0xFFFFFF)).astype(np.uint32)


def _dealt(part: np.ndarray, parts: int, *columns: np.ndarray) -> Iterator[tuple[int, list[np.ndarray]]]:
    order = np.argsort(part.astype(np.int16) if parts < 32768 else part, kind="stable")
    bounds = np.searchsorted(part[order], np.arange(parts + 1))
    columns = [c[order] for c in columns]
    for p in range(parts):
        a, b = bounds[p], bounds[p + 1]
        if b > a:
            yield p, [c[a:b] for c in columns]


def _low_bytes(x: np.ndarray, k: int) -> bytes:
    return np.ascontiguousarray(np.ascontiguousarray(x).view(np.uint8).reshape(len(x), -1)[:, :k]).tobytes()


def _from_low_bytes(data: bytes, k: int) -> np.ndarray:
    raw = np.frombuffer(data, np.uint8).reshape(-1, k)
    out = np.zeros((len(raw), 8), np.uint8)
    out[:, :k] = raw
    return out.view(np.uint64).ravel()


def frequent_fingerprints(texts: DataFrame, parts: int, over: int, most: int) -> np.ndarray:
    """Sorted (part << 24 | fingerprint) of the shingles held by more than `over` texts, the `most` commonest at most."""

    def send(batches):
        held: list[np.ndarray] = []

        def flush():
            part, low = fingerprints(np.concatenate(held), parts)
            rows = [(p, _low_bytes(c[0], 3)) for p, c in _dealt(part, parts, low)]
            return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.binary())], ["part", "low"])

        for b in text_slices(batches, SLICE):
            h, _ = shingle_sets(b.column("text"))
            held.append(h)
            if sum(map(len, held)) > MOST_HELD:
                yield flush()
                held.clear()
        if sum(map(len, held)):
            yield flush()

    def count(batches):
        by_part: dict[int, Counts] = {}
        for b in batches:
            for p, low in zip(b.column("part").to_pylist(), b.column("low").to_pylist()):
                by_part.setdefault(p, Counts()).add(_from_low_bytes(low, 3).astype(np.uint32))
        for p, counts in by_part.items():
            low, n = counts.over(over)
            yield pa.RecordBatch.from_arrays([pa.array((np.int64(p) << 24) + low), pa.array(n)], ["fp", "n"])

    sent = texts.mapInArrow(lean(send), "part int, low binary").repartitionById(parts, F.col("part"))
    found = written(sent.mapInArrow(lean(count), "fp long, n long"), "frequent")
    chosen = found
    if found.count() > most:
        levels = found.groupBy("n").agg(F.count("*").alias("k")).withColumn("upto", F.sum("k").over(Window.orderBy(F.desc("n")))).where(F.col("upto") <= most)
        least = levels.agg(F.min("n")).first()[0]
        chosen = found.where(F.col("n") >= least) if least is not None else found.limit(0)
    rows = chosen.select("fp").toArrow()
    forget(found)
    return np.sort(rows.column(0).to_numpy()) if rows.num_rows else np.zeros(0, np.int64)


class Counts:
    """How often each 24-bit number came: a list while there are few, an array of fixed size beyond MOST_HELD."""

    def __init__(self) -> None:
        self.held: list[np.ndarray] = []
        self.size = 0
        self.array: np.ndarray | None = None

    def add(self, low: np.ndarray) -> None:
        self.held.append(low)
        self.size += len(low)
        if self.size > 8 * MOST_HELD:
            if self.array is None:
                self.array = np.zeros(1 << 24, np.uint32)
            values, n = self._listed()
            self.array[values] += n.astype(np.uint32)
            self.held, self.size = [], 0

    def _listed(self) -> tuple[np.ndarray, np.ndarray]:
        low = np.sort(np.concatenate(self.held)) if self.held else np.zeros(0, np.uint32)
        begins = np.flatnonzero(np.r_[True, low[1:] != low[:-1]]) if len(low) else np.zeros(0, np.int64)
        return low[begins], np.diff(np.r_[begins, len(low)])

    def over(self, least: int) -> tuple[np.ndarray, np.ndarray]:
        """The numbers that came more than `least` times above chance (the mean of a full array), and how often."""
        values, n = self._listed()
        if self.array is not None:
            self.array[values] += n.astype(np.uint32)
            least += 4 * int(self.array.mean())
            values = np.flatnonzero(self.array > least)
            n = self.array[values]
        many = n > least
        return values[many].astype(np.int64), n[many].astype(np.int64)


def _is_in(sorted_: np.ndarray, values: np.ndarray) -> np.ndarray:
    if not len(sorted_):
        return np.zeros(len(values), bool)
    return sorted_[np.minimum(np.searchsorted(sorted_, values), len(sorted_) - 1)] == values


def sets_and_prefixes(texts: DataFrame, frequent: np.ndarray, parts: int) -> DataFrame:
    """doc_id, n, set_a, set_b, grp, prefix (of 8-byte hashes in order), written; texts without shingles have null keys."""
    shared = texts.sparkSession.sparkContext.broadcast(frequent)

    def run(batches):
        frequent = shared.value
        for b in text_slices(batches, SLICE):
            h, offsets = shingle_sets(b.column("text"))
            n = np.diff(offsets)
            row = np.repeat(np.arange(len(n)), n)
            part, low = fingerprints(h, parts)
            late = _is_in(frequent, (part.astype(np.int64) << 24) + low)
            runs = np.cumsum(~late)
            early_before = runs - ~late - np.repeat(np.r_[0, runs][offsets[:-1]], n)
            n_early = np.bincount(row[~late], minlength=len(n))
            within = np.arange(len(h)) - np.repeat(offsets[:-1], n)
            rank = np.where(late, n_early[row] + within - early_before, early_before)
            p = prefix_length(n)
            first = rank < p[row]
            prefix = np.empty(int(p.sum()), np.uint64)
            p_offsets = np.r_[0, np.cumsum(p)]
            prefix[p_offsets[:-1][row[first]] + rank[first]] = h[first]
            sum_a, sum_b = np.r_[np.uint64(0), np.cumsum(mix64(h ^ _K1))], np.r_[np.uint64(0), np.cumsum(mix64(h ^ _K2))]
            sum_p = np.r_[np.uint64(0), np.cumsum(mix64(prefix ^ _K1))]
            over = lambda s, o: (s[o[1:]] - s[o[:-1]]).view(np.int64)
            none = n == 0
            group = mix64(over(sum_p, p_offsets).view(np.uint64) * _K2 + n.astype(np.uint64)).view(np.int64)
            blobs = [prefix[x:y].tobytes() for x, y in zip(p_offsets[:-1].tolist(), p_offsets[1:].tolist())]
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), pa.array(n), pa.array(over(sum_a, offsets), mask=none), pa.array(over(sum_b, offsets), mask=none), pa.array(group, mask=none), pa.array(blobs, pa.binary())],
                ["doc_id", "n", "set_a", "set_b", "grp", "prefix"],
            )

    sets = written(texts.mapInArrow(lean(run), "doc_id long, n long, set_a long, set_b long, grp long, prefix binary"), "sets")
    shared.destroy()
    return sets


def group_pairs(sets: DataFrame, parts: int) -> DataFrame:
    """Candidate links a, b between groups: those of short runs with their evidence summed and tested, those of long runs."""

    def send(batches):
        held: list[tuple[np.ndarray, ...]] = []

        def flush():
            token, group, n, place = (np.concatenate(x) for x in zip(*held))
            groups, index = np.unique(group, return_inverse=True)
            sizes = np.zeros(len(groups), np.int64)
            sizes[index] = n
            # Copies in this task add nothing.
            order = np.lexsort((index, token))
            token, index, place = token[order], index[order], place[order]
            fresh = np.ones(len(token), bool)
            fresh[1:] = (token[1:] != token[:-1]) | (index[1:] != index[:-1])
            token, index, place = token[fresh], index[fresh], place[fresh]
            part = (token % np.uint64(parts * LOTS)).astype(np.int32)
            rows = []
            for p, (t, i, at) in _dealt(part, parts * LOTS, token, index, place):
                own, i = np.unique(i, return_inverse=True)
                rows.append((p, _low_bytes(t >> np.uint64(16), 6), i.astype("<u4").tobytes(), np.minimum(at, 65535).astype("<u2").tobytes(), groups[own].astype("<i8").tobytes(), sizes[own].astype("<i8").tobytes()))
            kinds = [pa.int32(), *[pa.binary()] * 5]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], ["part", "token", "idx", "place", "groups", "sizes"])

        seen: set[int] = set()
        for b in batches:
            group, n, prefix = b.column("grp").to_numpy(), b.column("n").to_numpy(), b.column("prefix").to_pylist()
            for g, m, blob in zip(group.tolist(), n.tolist(), prefix):
                if g in seen:
                    continue
                seen.add(g)
                t = np.frombuffer(blob, np.uint64)
                held.append((t, np.full(len(t), g, np.int64), np.full(len(t), m, np.int64), np.arange(len(t))))
            if sum(len(x[0]) for x in held) > MOST_ENTRIES:
                yield flush()
                held.clear()
                seen.clear()
        if held:
            yield flush()

    def meet(batches):
        # A lot's entries follow each other; one lot is held at a time.
        lot, got = None, []
        for b in batches:
            cols = [b.column(k).to_pylist() for k in ("part", "token", "idx", "place", "groups", "sizes")]
            for p, token, idx, place, groups, sizes in zip(*cols):
                if p != lot:
                    if got:
                        yield from _evidence(*(np.concatenate(x) for x in zip(*got)))
                    lot, got = p, []
                i = np.frombuffer(idx, "<u4")
                got.append((_from_low_bytes(token, 6), np.frombuffer(groups, "<i8")[i], np.frombuffer(sizes, "<i8")[i], np.frombuffer(place, "<u2").astype(np.int64)))
        if got:
            yield from _evidence(*(np.concatenate(x) for x in zip(*got)))

    schema = "a long, b long, n_a long, n_b long, c long, last_a long, last_b long, chained boolean"
    entries = sets.where("n > 0").select("grp", "n", "prefix").mapInArrow(lean(send), "part int, token binary, idx binary, place binary, groups binary, sizes binary")
    dealt = entries.repartitionById(parts, F.floor(F.col("part") / LOTS).cast("int")).sortWithinPartitions("part")
    evidence = written(dealt.mapInArrow(lean(meet), schema), "evidence")
    summed = evidence.where("not chained").groupBy("a", "b").agg(F.max("n_a").alias("n_a"), F.max("n_b").alias("n_b"), F.sum("c").alias("c"), F.max("last_a").alias("last_a"), F.max("last_b").alias("last_b"))
    need = F.floor((4 * (F.col("n_a") + F.col("n_b")) + 8) / 9)
    suffix = lambda n: F.floor((4 * F.col(n) + 4) / 5) - 1
    fits = (F.col("c") + F.least(F.col("n_a") - F.col("last_a"), F.col("n_b") - F.col("last_b")) - 1 >= need) & (F.col("c") + F.greatest(suffix("n_a"), suffix("n_b")) >= need)
    return summed.where(fits).select("a", "b").unionByName(evidence.where("chained").select("a", "b"))


def _evidence(token: np.ndarray, group: np.ndarray, n: np.ndarray, place: np.ndarray) -> Iterator[pa.RecordBatch]:
    order = np.lexsort((group, n, token))
    token, group, n, place = token[order], group[order], n[order], place[order]
    fresh = np.ones(len(token), bool)
    fresh[1:] = (token[1:] != token[:-1]) | (group[1:] != group[:-1])
    token, group, n, place = token[fresh], group[fresh], n[fresh], place[fresh]
    begins = np.flatnonzero(np.r_[True, token[1:] != token[:-1]])
    size = np.diff(np.r_[begins, len(token)])
    keep = np.repeat(size > 1, size)
    token, group, n, place, run = token[keep], group[keep], n[keep], place[keep], np.repeat(size, size)[keep]
    first, second = [], []
    for k in range(1, LONG_RUN):
        at = np.flatnonzero((token[:-k] == token[k:]) & (run[:-k] <= LONG_RUN)) if len(token) > k else np.zeros(0, np.int64)
        if not len(at):
            break
        at = at[5 * n[at] >= 4 * n[at + k]]
        first.append(at)
        second.append(at + k)
    chain = np.flatnonzero((token[:-1] == token[1:]) & (run[:-1] > LONG_RUN) & (5 * n[:-1] >= 4 * n[1:])) if len(token) else np.zeros(0, np.int64)
    names = ["a", "b", "n_a", "n_b", "c", "last_a", "last_b", "chained"]

    def batches(cols, chained):
        for at in range(0, len(cols[0]), 50_000):
            part = [pa.array(c[at : at + 50_000]) for c in cols]
            yield pa.RecordBatch.from_arrays([*part, pa.array(np.full(len(part[0]), chained))], names)

    if first and sum(map(len, first)):
        i, j = np.concatenate(first), np.concatenate(second)
        swap = group[i] > group[j]
        i, j = np.where(swap, j, i), np.where(swap, i, j)
        order = np.lexsort((group[j], group[i]))
        i, j = i[order], j[order]
        begins = np.flatnonzero(np.r_[True, (group[i][1:] != group[i][:-1]) | (group[j][1:] != group[j][:-1])])
        c = np.diff(np.r_[begins, len(i)])
        yield from batches([group[i][begins], group[j][begins], n[i][begins], n[j][begins], c, np.maximum.reduceat(place[i], begins), np.maximum.reduceat(place[j], begins)], False)
    if len(chain):
        pairs = np.unique(np.stack([np.minimum(group[chain], group[chain + 1]), np.maximum(group[chain], group[chain + 1])], axis=1), axis=0)
        zero = np.zeros(len(pairs), np.int64)
        yield from batches([pairs[:, 0], pairs[:, 1], zero, zero, zero, zero, zero], True)


class Forest:
    def __init__(self, n: int):
        self.up = list(range(n))

    def root(self, i: int) -> int:
        while self.up[i] != i:
            self.up[i] = self.up[self.up[i]]
            i = self.up[i]
        return i

    def join(self, i: int, j: int) -> bool:
        i, j = self.root(i), self.root(j)
        self.up[max(i, j)] = min(i, j)
        return i != j


def tile_links(sets: list[np.ndarray], side: np.ndarray) -> list[tuple[int, int]]:
    """A spanning forest of the links between the sets of a tile: all pairs where side is 0 alone, else those across."""
    n = np.array([len(x) for x in sets], np.int64)
    k = len(sets)
    row = np.repeat(np.arange(k), n)
    flat = np.concatenate(sets)
    order = np.argsort(flat, kind="stable")
    flat, row = flat[order], row[order]
    begins = np.flatnonzero(np.r_[True, flat[1:] != flat[:-1]])
    size = np.diff(np.r_[begins, len(flat)])
    shared = np.repeat(size > 1, size)
    row, column = row[shared], np.repeat(np.cumsum(size > 1) - 1, size)[shared]
    common = np.zeros((k, k))
    width = 8192
    bounds = np.searchsorted(column, np.arange(0, (int(column[-1]) if len(column) else -1) + width + 1, width))
    for c, (a, b) in enumerate(zip(bounds[:-1].tolist(), bounds[1:].tolist())):
        grid = np.zeros((k, width), np.float32)
        grid[row[a:b], column[a:b] - c * width] = 1
        common += grid @ grid.T
    common = common.astype(np.int64)
    linked = 100 * common >= 80 * (n[:, None] + n[None, :] - common)
    linked &= np.triu(np.ones((k, k), bool), 1)
    if side.any():
        linked &= side[:, None] != side[None, :]
    forest = Forest(k)
    return [(i, j) for i, j in zip(*(x.tolist() for x in np.nonzero(linked))) if forest.join(i, j)]


def _compared(dealt: DataFrame) -> DataFrame:
    """dealt: fam, i, j, side, rep, hashes. a, b: a spanning forest of the links in each tile (fam, i, j)."""

    def compare(batches):
        key, reps, sets, sides = None, [], [], []

        def links():
            pairs = tile_links(sets, np.array(sides)) if len(sets) > 1 else []
            return pa.RecordBatch.from_arrays([pa.array([reps[i] for i, _ in pairs], pa.int64()), pa.array([reps[j] for _, j in pairs], pa.int64())], ["a", "b"])

        for b in batches:
            for fam, i, j, side, rep, blob in zip(*(b.column(c).to_pylist() for c in ("fam", "i", "j", "side", "rep", "hashes"))):
                if (fam, i, j) != key:
                    if len(sets) > 1:
                        yield links()
                    key, reps, sets, sides = (fam, i, j), [], [], []
                reps.append(rep)
                sets.append(np.frombuffer(blob, np.uint64))
                sides.append(side)
        if len(sets) > 1:
            yield links()

    together = dealt.repartition(partitions(dealt.sparkSession), "fam", "i", "j").sortWithinPartitions("fam", "i", "j")
    return together.mapInArrow(lean(compare), "a long, b long")


def _hashed(texts: DataFrame, placed: DataFrame, n: int) -> DataFrame:
    """placed (rep and more columns, n rows) with the hashes of each rep's set."""
    more = [c for c in placed.columns if c != "rep"]

    def hash_sets(batches):
        for b in text_slices(batches, SLICE):
            h, offsets = shingle_sets(b.column("text"))
            blobs = [h[x:y].tobytes() for x, y in zip(offsets[:-1].tolist(), offsets[1:].tolist())]
            yield pa.RecordBatch.from_arrays([b.column("rep"), *(b.column(c) for c in more), pa.array(blobs, pa.binary())], ["rep", *more, "hashes"])

    chosen = texts.withColumnRenamed("doc_id", "rep").join(F.broadcast(placed) if n <= MOST_BROADCAST_IDS else placed, "rep").select("rep", "text", *more)
    return chosen.mapInArrow(lean(hash_sets), ", ".join(f"{c} {dict(placed.dtypes)[c]}" for c in ("rep", *more)) + ", hashes binary")


def verified_links(texts: DataFrame, members: DataFrame) -> DataFrame:
    """members: rep (doc_id of a text with the set), n (its size), fam. Returns a, b: enough links to connect what is linked."""
    members = written(members, "members")
    blocks = F.greatest(F.ceil(F.count("*") / BLOCK), F.ceil(F.sum("n") / BLOCK_SHINGLES)).cast("int")
    families = members.groupBy("fam").agg(F.count("*").alias("k"), blocks.alias("blocks")).where("k > 1").select("fam", "blocks")
    placed = written(members.join(families, "fam").select("rep", "n", "fam", "blocks", F.pmod(F.xxhash64("rep"), "blocks").cast("int").alias("block")), "placed")
    forget(members)
    n, most = placed.agg(F.count("*"), F.max("blocks")).first()
    # Each block with itself and with the first one.
    with_all = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda j: F.struct(F.lit(0).alias("i"), j.alias("j")))
    own = F.struct(F.col("block").alias("i"), F.col("block").alias("j"))
    first = F.struct(F.lit(0).alias("i"), F.col("block").alias("j"))
    tiles = F.when(F.col("block") == 0, with_all).otherwise(F.array(first, own))
    dealt = _hashed(texts, placed.select("rep", "fam", "blocks", "block"), n).withColumn("tile", F.explode(tiles))
    side = F.when((F.col("tile.i") != F.col("tile.j")) & (F.col("block") == F.col("tile.j")), 1).otherwise(0)
    links = written(_compared(dealt.select("fam", "tile.i", "tile.j", side.alias("side"), "rep", "hashes")), "verified")
    if not most or most == 1:
        return links
    # Large families: what the links so far leave apart. Parts of over a block have blocks of their own, others share some.
    labels = components(links).withColumnRenamed("node", "rep")
    parted = written(placed.where("blocks > 1").join(labels, "rep", "left").select("rep", "n", "fam", F.coalesce("label", "rep").alias("part")), "parted")
    parts = parted.groupBy("fam", "part").agg(blocks.alias("blocks"), F.count("*").alias("k"), F.sum("n").alias("n"))
    shares = parts.withColumn("owner", F.when(F.col("blocks") > 1, F.col("part"))).groupBy("fam", "owner").agg(F.when(F.col("owner").isNull(), F.greatest(F.ceil(F.sum("k") / BLOCK), F.ceil(F.sum("n") / BLOCK_SHINGLES))).otherwise(F.max("blocks")).cast("int").alias("shares"), F.sum("k").alias("k"), F.count("*").alias("parts"))
    several = shares.groupBy("fam").agg(F.sum("parts").alias("parts")).where("parts > 1").select("fam")
    shares = written(shares.join(several, "fam"), "shares")
    if shares.isEmpty():
        return links
    owned = parts.where("blocks > 1").select("fam", "part", F.col("part").alias("owner"))
    again = parted.join(several, "fam").join(owned, ["fam", "part"], "left")
    share = shares.withColumnRenamed("fam", "f").withColumnRenamed("owner", "o").select("f", "o", "shares")
    again = again.join(share, (F.col("fam") == F.col("f")) & F.col("owner").eqNullSafe(F.col("o"))).select("rep", "fam", "owner", F.pmod(F.xxhash64("rep"), "shares").cast("int").alias("share"))
    again = written(again, "again")
    cells = shares.select("fam", "owner", F.explode(F.sequence(F.lit(0), F.col("shares") - 1)).alias("share")).withColumn("cell", F.xxhash64("owner", "share"))
    a, b = cells.select("fam", F.col("owner").alias("own_a"), F.col("cell").alias("i")), cells.select("fam", F.col("owner").alias("own_b"), F.col("cell").alias("j"))
    pairs = a.join(b, "fam").where("i <= j and (own_a is null or own_b is null or own_a <> own_b)").select("fam", "i", "j")
    ends = pairs.select("fam", "i", "j", F.col("i").alias("cell"), F.lit(0).alias("side")).unionByName(pairs.where("i <> j").select("fam", "i", "j", F.col("j").alias("cell"), F.lit(1).alias("side")))
    hashed = _hashed(texts, again.select("rep", "fam", F.xxhash64("owner", "share").alias("cell")), again.count())
    return links.unionByName(_compared(hashed.join(ends, ["fam", "cell"]).select("fam", "i", "j", "side", "rep", "hashes")))


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id (the smallest doc_id reachable by links) for each row of docs."""
    spark = docs.sparkSession
    parts = partitions(spark)
    texts = doc_text(docs)
    frequent = frequent_fingerprints(texts, parts, FREQUENT, MOST_FREQUENT)
    sets = sets_and_prefixes(texts, frequent, parts)
    known = sets.where("n > 0 and doc_id is not null")
    # One row for each distinct set.
    distinct = written(known.groupBy("set_a", "set_b").agg(F.min("doc_id").alias("rep"), F.min("grp").alias("grp"), F.min("n").alias("n")), "distinct")
    families = components(group_pairs(known, parts)).withColumnRenamed("node", "grp")
    members = distinct.join(families, "grp", "left").select("rep", "n", F.coalesce("label", "grp").alias("fam"))
    labels = components(verified_links(texts.where("doc_id is not null"), members))
    rooted = distinct.join(labels.withColumnRenamed("node", "rep"), "rep", "left").select("set_a", "set_b", F.coalesce("label", "rep").alias("root"))
    return sets.select("doc_id", "n", "set_a", "set_b").join(rooted, ["set_a", "set_b"], "left").select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), F.coalesce("root", "doc_id")).alias("component_id"))


def keep_one_each(docs: DataFrame) -> DataFrame:
    """The rows of docs that stay, with all their columns: of each component the row with its smallest doc_id.

    Rows without shingles and rows with a null doc_id stay; rows that share the doc_id that stays, stay together.
    """
    (kept_id,) = spare_name(docs, "kept_id")
    kept = near_duplicates(docs).where("component_id is null or component_id = doc_id").select(F.col("doc_id").alias(kept_id)).distinct()
    return docs.join(kept, F.col("doc_id").eqNullSafe(F.col(kept_id)), "left_semi")


def op4_ngram_join(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))
