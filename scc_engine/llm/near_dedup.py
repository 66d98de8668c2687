"""Near duplicates by a chosen-path set similarity join.

Each document has minwise tokens, one for each of COORDINATES hash functions. The trees' roots hold all documents; a
node picks coordinates, and its documents go down one branch for each choice, to the child that their tokens there name. Small
nodes are compared exhaustively. A large node compares all its documents with one of them, its pivot, and goes on down,
unless all are linked by then. Independent trees make it all but certain that a pair of the wanted similarity meets.

Documents that share much would go down together for ever, each level making BRANCHES rows of every one. A pivot's group (all
documents of the nodes that it leads) is therefore compared exhaustively as well, and goes no further, where that makes no more rows
than one level, or where those close to the pivot are a fair share of it. Of a
pair in two components one is outside the pivot's own, so only those are held, in blocks, and the group passes by; each block's sets
are counted against a passing one all at once.

Comparisons are of tokens first, in groups of full sets; a pair that might do is confirmed on its full sets. Documents
with the same set are one node of the join, so copies cost nothing there. Tables that no later step reads are deleted."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scc_engine.llm.common import discard, kept, made_of, stage
from scc_engine.llm.linking import components

COORDINATES = 64
#: Children of the roots of all trees, and the coordinates that name each; a pair at 0.75 misses all of them once in 10^7.
ROOTS, ROOT_PICKS = 20, 2
#: The branches of other nodes, and the coordinates that each picks: a pair at 0.75 has 2.5 children, one at 0.3 that shares a
#: passage 0.2, so that large nodes fall apart in a few levels.
BRANCHES, PICKS = 6, 3
#: A node with no more documents is compared exhaustively.
SMALL = 24
#: How deep a path goes before what is left of a node is compared exhaustively whatever its size, in blocks.
DEPTH = 4
#: A pair with fewer equal tokens than this is given up; of pairs at 0.75, one in 10^7 has fewer.
EQUAL = 28
#: Equal tokens with the pivot that make a document close to it, and the share of close ones, one in so many, that makes a group dense.
CLOSE, DENSE = 44, 16
#: Documents that a task holds, and those that pass by them, in a comparison by blocks.
HELD, PASSING = 256, 8192
#: A group with no more documents is compared exhaustively: each of them is held once and passes by all blocks, BRANCHES rows at most.
WHOLE = (BRANCHES - 1) * HELD
#: Bits that tell which documents' texts may be wanted.
FILTER_BITS = 1 << 24

_mult = np.random.default_rng(7).integers(1, 2**63, size=COORDINATES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


def shingles(text: bytes | None, size: int = 5) -> np.ndarray:
    """Sorted 64-bit hashes of the distinct runs of `size` words, A-Z in lower case; of fewer words, the one run of all."""
    found = (text or b"").lower().split()
    if not found:
        return np.empty(0, dtype=np.uint64)
    known: dict[bytes, int] = kept("near_dedup", dict)
    got = list(map(known.get, found))
    if None in got:
        for i, h in enumerate(got):
            if h is None:
                got[i] = h = xxhash.xxh64_intdigest(found[i])
                if len(known) < 300_000 and len(found[i]) < 40:
                    known[found[i]] = h
    h = np.array(got, dtype=np.uint64)
    width = min(size, len(h))
    out = np.full(len(h) - width + 1, width, dtype=np.uint64)
    for i in range(width):
        out = out * np.uint64(0xD6E8FEB86659FD93) + h[i : i + len(out)]
    return np.unique(_mix(out))


def tokens(of: np.ndarray) -> np.ndarray:
    """The minwise token of each coordinate, as 32 bits."""
    best = np.full(COORDINATES, np.iinfo(np.uint64).max, dtype=np.uint64)
    for at in range(0, len(of), 4096):
        np.minimum(best, (of[at : at + 4096] * _mult[:, None]).min(axis=1), out=best)
    return (best >> np.uint64(32)).astype(np.uint32)


def sketches(docs: DataFrame, size: int = 5) -> DataFrame:
    """doc_id, n_shingles, digest of the set and its minwise tokens."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, digest, sig = [], [], []
            for text in batch.column(1).cast(pa.binary()).to_pylist():
                of = shingles(text, size)
                n.append(len(of))
                digest.append(hashlib.blake2b(of.tobytes(), digest_size=16).digest())
                sig.append(tokens(of).tobytes() if len(of) else b"")
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(digest, pa.binary()), pa.array(sig, pa.binary())], ["doc_id", "n_shingles", "digest", "sig"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {dict(docs.dtypes)['doc_id']}, n_shingles bigint, digest binary, sig binary")


def _children(keys: np.ndarray, sigs: np.ndarray) -> np.ndarray:
    """The children's keys, BRANCHES of them for each row: the node's key picks coordinates, the tokens there the child."""
    out = np.empty((len(keys), BRANCHES), dtype=np.uint64)
    pick, rows = _mix(keys), np.arange(len(keys))
    step = (pick >> np.uint64(40)) % np.uint64(COORDINATES // 2) * np.uint64(2) + np.uint64(1)  # odd, so that no coordinate comes twice
    for b in range(BRANCHES):
        key = _mix(keys + np.uint64(b + 1))
        for p in range(PICKS):
            at = (pick + step * np.uint64(b * PICKS + p)) % np.uint64(COORDINATES)
            key = _mix(key + sigs[rows, at.astype(np.int64)].astype(np.uint64))
        out[:, b] = key
    return out


def _matrix(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), dtype=np.uint32).reshape(-1, COORDINATES)


def roots(nodes: DataFrame) -> DataFrame:
    """key and nid of the children of all trees' roots; the roots' coordinates are all different."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order = np.random.default_rng(11).permutation(COORDINATES)[: ROOTS * ROOT_PICKS]
        for batch in batches:
            if batch.num_rows:
                picked = _matrix(batch.column(1))[:, order].astype(np.uint64).reshape(-1, ROOTS, ROOT_PICKS)
                keys = np.broadcast_to((np.arange(ROOTS, dtype=np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15), picked.shape[:2])
                for p in range(ROOT_PICKS):
                    keys = _mix(keys + picked[:, :, p])
                nid = np.repeat(batch.column(0).to_numpy(), ROOTS)
                yield pa.RecordBatch.from_arrays([pa.array(keys.ravel().view(np.int64)), pa.array(nid)], ["key", "nid"])

    return nodes.select("nid", "sig").mapInArrow(run, "key bigint, nid bigint")


def descend(members: DataFrame) -> DataFrame:
    """key and nid of the children, from key, nid and sig."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                keys = _children(batch.column(0).to_numpy().view(np.uint64), _matrix(batch.column(2)))
                nid = np.repeat(batch.column(1).to_numpy(), BRANCHES)
                yield pa.RecordBatch.from_arrays([pa.array(keys.ravel().view(np.int64)), pa.array(nid)], ["key", "nid"])

    return members.select("key", "nid", "sig").mapInArrow(run, "key bigint, nid bigint").distinct()


PAIRS = "a bigint, b bigint, equal int"


def _record(a: list, b: list, equal: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(equal, pa.int32())], ["a", "b", "equal"])


def compare_nodes(members: DataFrame) -> DataFrame:
    """The pairs that might do within each node, from key, nid, comp and sig; pairs of one component are passed over.

    Nodes come one after the other in their task; of a node, its tokens are held, and pairs are made in blocks."""

    def pairs(nid: np.ndarray, comp: np.ndarray, sig: np.ndarray) -> Iterator[pa.RecordBatch]:
        block = max(1, 2_000_000 // (len(nid) * COORDINATES))
        for at in range(0, len(nid), block):
            equal = (sig[at : at + block, None, :] == sig[None, :, :]).sum(axis=2)
            i, j = np.nonzero((equal >= EQUAL) & (comp[at : at + block, None] != comp[None, :]))
            keep = nid[i + at] < nid[j]
            i, j = i[keep], j[keep]
            if len(i):
                yield _record(nid[i + at], nid[j], equal[i, j])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest: pa.Table | None = None

        def groups(table: pa.Table) -> Iterator[pa.RecordBatch]:
            key = table["key"].to_numpy()
            edges = np.flatnonzero(np.diff(key)) + 1
            nid, comp, sig = table["nid"].to_numpy(), table["comp"].to_numpy(), _matrix(table["sig"])
            for a, b in zip([0, *edges], [*edges, len(key)], strict=True):
                if b - a > 1:
                    yield from pairs(nid[a:b], comp[a:b], sig[a:b])

        for batch in batches:
            if not batch.num_rows:
                continue
            table = pa.Table.from_batches([batch])
            table = table if rest is None else pa.concat_tables([rest, table])
            key = table["key"].to_numpy()
            cut = int(np.searchsorted(key, key[-1]))  # the last node may go on in the next batch
            yield from groups(table.slice(0, cut)) if cut else ()
            rest = table.slice(cut)
        if rest is not None:
            yield from groups(rest)

    return members.select("key", "nid", "comp", "sig").repartition("key").sortWithinPartitions("key").mapInArrow(run, PAIRS)


def compare_pairs(pairs: DataFrame, least: int = EQUAL) -> DataFrame:
    """The pairs of a, b, sig_a, sig_b with at least so many equal tokens."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                equal = (_matrix(batch.column(2)) == _matrix(batch.column(3))).sum(axis=1)
                keep = equal >= least
                yield _record(batch.column(0).to_numpy()[keep], batch.column(1).to_numpy()[keep], equal[keep])

    return pairs.select("a", "b", "sig_a", "sig_b").mapInArrow(run, PAIRS)


def similar(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    common = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * common >= percent * (len(a) + len(b) - common)


def confirm(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Those of pairs (a, b) that are similar on their full sets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = [similar(np.frombuffer(x, dtype=np.uint64), np.frombuffer(y, dtype=np.uint64), percent) for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True)]
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    both = pairs.select("a", "b").join(sets.select(F.col("nid").alias("a"), F.col("set").alias("x")), "a").join(sets.select(F.col("nid").alias("b"), F.col("set").alias("y")), "b")
    return both.select("a", "b", "x", "y").mapInArrow(run, "a bigint, b bigint")


class _Held:
    """The documents that a task holds, with an index from the elements of their sets to them."""

    def __init__(self):
        self.nid, self.comp, self.sets, self.index = [], [], [], None

    def add(self, part: pa.RecordBatch) -> None:
        self.nid += part["nid"].to_pylist()
        self.comp += part["comp"].to_pylist()
        self.sets += [np.frombuffer(x, dtype=np.uint64) for x in part["set"].to_pylist()]

    def common(self, other: np.ndarray) -> np.ndarray:
        """How many elements each held set has in common with the other."""
        if self.index is None:
            every, owner = np.concatenate(self.sets), np.repeat(np.arange(len(self.sets)), [len(x) for x in self.sets])
            order = np.argsort(every, kind="stable")
            known, first = np.unique(every[order], return_index=True)
            self.index = known, np.append(first, len(every)), owner[order]
            self.sizes = np.array([len(x) for x in self.sets])
        known, first, owner = self.index
        at = np.minimum(np.searchsorted(known, other), len(known) - 1)
        at = at[known[at] == other]
        n = first[at + 1] - first[at]
        place = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(first[at], n)
        return np.bincount(owner[place], minlength=len(self.sets))


def compare_blocks(rows: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) of each cell between its held (side 0) and its passing (side 1) documents, from cell, side, nid, comp and set;
    only as many as join components."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cell, held, root = None, _Held(), {}

        def find(x: int) -> int:
            while x in root:
                x = root[x]
            return x

        def against(part: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
            links = []
            for nid, comp, packed in zip(part["nid"].to_pylist(), part["comp"].to_pylist(), part["set"].to_pylist(), strict=True):
                mine = find(comp)
                if all(find(c) == mine for c in held.comp):
                    continue
                other = np.frombuffer(packed, dtype=np.uint64)
                common = held.common(other)
                for i in np.flatnonzero(100 * common >= percent * (held.sizes + len(other) - common)):
                    theirs, mine = find(held.comp[i]), find(comp)
                    if theirs != mine:
                        root[max(theirs, mine)] = min(theirs, mine)
                        links.append((held.nid[i], nid))
            if links:
                yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in links], pa.int64()) for k in (0, 1)], ["a", "b"])

        for batch in batches:
            if not batch.num_rows:
                continue
            cells, sides = batch["cell"].to_numpy(), batch["side"].to_numpy()
            edges = (np.flatnonzero((np.diff(cells) != 0) | (np.diff(sides) != 0)) + 1).tolist()
            for a, b in zip([0, *edges], [*edges, len(cells)], strict=True):
                part = batch.slice(a, b - a)
                if cells[a] != cell:
                    cell, held, root = cells[a], _Held(), {}
                if sides[a] == 0:
                    held.add(part)
                elif held.nid:
                    yield from against(part)

    columns = rows.select("cell", "side", "nid", "comp", "set")
    return columns.repartition("cell").sortWithinPartitions("cell", "side").mapInArrow(run, "a bigint, b bigint")


def cells(held: DataFrame, passing: DataFrame, block: int = HELD, chunk: int = PASSING) -> DataFrame:
    """cell, side, nid and comp: each group's held documents (group, nid, comp), in blocks, with its passing ones, in chunks. Every
    block meets every chunk in a cell of their own, so no task has more than a block and a chunk."""
    shape = held.groupBy("group").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("blocks"))
    shape = shape.join(passing.groupBy("group").agg(F.ceil(F.count(F.lit(1)) / chunk).cast("int").alias("chunks")), "group")

    def dealt(rows: DataFrame, side: int, own: str, other: str) -> DataFrame:
        rows = rows.join(shape, "group").withColumn("own", F.pmod(F.xxhash64("nid"), F.col(own)).cast("int"))
        rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col(other) - 1)))
        place = ("own", "other") if side == 0 else ("other", "own")
        return rows.select(F.xxhash64("group", *place).alias("cell"), F.lit(side).alias("side"), "nid", "comp")

    return dealt(held, 0, "blocks", "chunks").unionByName(dealt(passing, 1, "chunks", "blocks"))


def likely(docs: DataFrame, wanted: DataFrame, bits: int = FILTER_BITS, row: str = "doc_id", want: str = "rep") -> DataFrame:
    """docs without most rows whose doc_id is no rep of wanted, or so by other columns, so that their texts needn't be shuffled: of rows that
    aren't wanted, those pass whose hash one that is has too."""
    place = lambda c: F.pmod(F.xxhash64(c), F.lit(bits))
    bit = lambda c: F.expr(f"shiftleft(1L, CAST({c} & 63 AS INT))")
    words = wanted.select(place(want).alias("at")).groupBy(F.shiftright("at", 6).alias("word")).agg(F.bit_or(bit("at")).alias("bits"))
    rows = docs.withColumn("at", place(row)).withColumn("word", F.shiftright("at", 6))
    rows = rows.join(F.broadcast(words), "word")  # bits / 64 rows of words at most
    return rows.where(F.col("bits").bitwiseAND(bit("at")) != 0).select(*docs.columns)


def full_sets(docs: DataFrame, wanted: DataFrame, size: int) -> DataFrame:
    """nid and set of the wanted (nid, rep, digest), from the texts of their representatives."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            nid, out = [], []
            for n, digest, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).cast(pa.binary()).to_pylist(), strict=True):
                of = shingles(text, size).tobytes()
                if hashlib.blake2b(of, digest_size=16).digest() == digest:  # another row may have the doc_id
                    nid.append(n)
                    out.append(of)
            yield pa.RecordBatch.from_arrays([pa.array(nid, pa.int64()), pa.array(out, pa.binary())], ["nid", "set"])

    rows = likely(docs.select("doc_id", "text"), wanted).join(wanted, F.col("doc_id").eqNullSafe(F.col("rep")))
    return rows.select("nid", "digest", "text").mapInArrow(run, "nid bigint, set binary")


def repeats(rows: DataFrame) -> bool:
    """Whether any doc_id, null included, is there twice."""
    return not rows.groupBy("doc_id").count().where("count > 1").isEmpty()


class _Forest:
    """Which component each linked node is in; others are their own."""

    def __init__(self, spark):
        self.table = spark.createDataFrame([], "node bigint, root bigint")

    def of(self, rows: DataFrame, node: str, name: str) -> DataFrame:
        known = self.table.select(F.col("node").alias(node), F.col("root").alias(name))
        return rows.join(known, node, "left").withColumn(name, F.coalesce(name, node))

    def link(self, links: DataFrame) -> None:
        """Adds links; what was made by of() before must have been staged."""
        if links.isEmpty():
            return discard(links)
        joined = self.of(self.of(links, "a", "ca"), "b", "cb").select(F.col("ca").alias("a"), F.col("cb").alias("b"))
        found = components(joined)
        moved = self.table.join(found.select(F.col("node").alias("root"), F.col("root").alias("to")), "root", "left").select("node", F.coalesce("to", "root").alias("root"))
        new = found.join(self.table.select("node"), "node", "left_anti")
        before, self.table = self.table, stage(moved.unionByName(new), "forest")
        discard(before, found, links)


def _blocks(groups: DataFrame, forest: _Forest) -> DataFrame:
    """The cells that compare each group (group, nid, pivot) exhaustively: of a pair in two components, one is held that is not
    in the pivot's."""
    rows = forest.of(forest.of(groups, "nid", "comp"), "pivot", "main")
    rows = stage(rows.select("group", "nid", "comp", (F.col("comp") != F.col("main")).alias("out")), "members")
    return made_of(cells(rows.where("out"), rows), rows)


def near_duplicates(docs: DataFrame, percent: int = 75, size: int = 5, small: int = SMALL, depth: int = DEPTH, whole: int = WHOLE) -> DataFrame:
    """doc_id, n_shingles and component_id of each row: components by links of at least `percent` Jaccard similarity
    between sets of runs of `size` words, each named by its smallest doc_id.

    Edge cases: a document without words has the empty set, is linked with nothing and is its own component; rows of
    one doc_id are documents of their own, whose component has that doc_id as any other's; a null doc_id is larger than any
    other; an empty table gives no rows; other columns are ignored.
    """
    docs = docs.select("doc_id", "text")
    sketch = stage(sketches(docs, size), "sketches")
    again = repeats(sketch)
    nodes = sketch.where(F.col("n_shingles") > 0).groupBy("digest").agg(F.min("doc_id").alias("rep"), F.min("sig").alias("sig"))
    nodes = stage(nodes.withColumn("nid", F.monotonically_increasing_id()), "nodes")
    sigs = nodes.select("nid", "sig")
    forest, sets = _Forest(docs.sparkSession), None

    def with_sets(wanted: DataFrame) -> DataFrame:
        """nid and set: what is there, and the wanted (nid) that aren't yet."""
        if sets is not None:
            wanted = wanted.join(sets.select("nid"), "nid", "left_anti")
        wanted = stage(wanted.join(nodes, "nid").select("nid", "rep", "digest"), "wanted")
        if sets is not None and wanted.isEmpty():
            discard(wanted)
            return sets
        found = full_sets(docs, wanted, size)
        found = stage(found.dropDuplicates(["nid"]) if again else found, "sets")
        discard(wanted)
        return found if sets is None else made_of(sets.unionByName(found), sets, found)

    rows = roots(nodes)
    for level in range(1, depth + 1):
        rows = stage(rows, "paths")
        if level > 1:
            discard(left)
        seen = forest.of(rows, "nid", "comp") if level > 1 else rows.withColumn("comp", F.col("nid"))
        # another order of the documents each time, so that one without close ones doesn't lead for ever
        first = F.min("nid") if level == 1 else F.min_by("nid", F.xxhash64("nid", F.lit(level)))
        met = seen.groupBy("key").agg(F.count(F.lit(1)).alias("n"), first.alias("pivot"), F.bit_xor(F.xxhash64("nid")).alias("sum"), F.min("comp").alias("least"), F.max("comp").alias("most"))
        met = met.where((F.col("n") > 1) & (F.col("least") < F.col("most"))).select("key", "n", "pivot", "sum")
        seen = stage(seen.join(met, "key"), "met")
        discard(rows)
        if seen.isEmpty():
            break
        few = seen.where(F.col("n") <= small)
        once = few.groupBy("n", "pivot", "sum").agg(F.min("key").alias("key")).select("key")  # the same documents may meet in many trees
        known = sigs if level == 1 else likely(sigs, seen, row="nid", want="nid")  # nearly all are wanted first, few later
        near = compare_nodes(few.join(once, "key").join(known, "nid"))
        last = level == depth
        many = seen.where(F.col("n") > small).select(F.col("key").alias("group") if last else F.col("pivot").alias("group"), "pivot", "nid").distinct()
        many = stage(many, "large")
        stars = many.where(F.col("nid") != F.col("pivot")).select(F.col("pivot").alias("a"), F.col("nid").alias("b")).distinct()
        stars = stars.join(known.select(F.col("nid").alias("a"), F.col("sig").alias("sig_a")), "a").join(known.select(F.col("nid").alias("b"), F.col("sig").alias("sig_b")), "b")
        stars = stage(compare_pairs(stars), "stars")
        pairs = stage(near.unionByName(stars).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "pairs")
        sets = with_sets(pairs.select(F.explode(F.array("a", "b")).alias("nid")).unionByName(many.select("nid")).distinct())
        ends = pairs.select(F.explode(F.array("a", "b")).alias("nid"))
        forest.link(stage(confirm(pairs, sets if level == 1 else likely(sets, ends, row="nid", want="nid"), percent), "confirmed"))
        dense = many.select("group").distinct()
        if not last:
            close = stars.where(F.col("equal") >= CLOSE).groupBy("a").agg(F.count(F.lit(1)).alias("close"))
            dense = many.groupBy("group").agg(F.count(F.lit(1)).alias("n")).join(close, F.col("group") == F.col("a"), "left")
            fair = (F.col("close") >= small) & (F.col("close") * DENSE >= F.col("n"))
            dense = stage(dense.where((F.col("n") <= whole) | fair).select("group"), "dense")
        if not dense.isEmpty():
            compared = _blocks(many.join(dense, "group"), forest)
            forest.link(stage(compare_blocks(compared.join(likely(sets, compared, row="nid", want="nid"), "nid"), percent), "group-links"))
            discard(compared)
        discard(pairs, many, stars)
        if last:
            break
        left = seen.where(F.col("n") > small).select("key", "nid", "pivot").join(dense, F.col("pivot") == F.col("group"), "left_anti")
        left = stage(forest.of(left, "nid", "comp"), "left")
        going = left.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.min("comp").alias("least"), F.max("comp").alias("most")).where(F.col("least") < F.col("most")).select("key")
        discard(seen, dense)
        rows = descend(left.join(going, "key").join(sigs, "nid"))
    named = forest.of(nodes.select("digest", "nid", "rep"), "nid", "root")
    least = named.groupBy("root").agg(F.min("rep").alias("component_id"))
    names = stage(named.join(least, "root").select("digest", "component_id"), "names")
    discard(sets, nodes, forest.table)
    empty = sketch.where(F.col("n_shingles") == 0).select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    return sketch.where(F.col("n_shingles") > 0).join(names, "digest").select("doc_id", "n_shingles", "component_id").unionByName(empty)


def keep_one(docs: DataFrame, **how) -> DataFrame:
    """docs, one document of each component: the one with the smallest doc_id. A row that is there twice stays once."""
    named = near_duplicates(docs, **how)
    again = repeats(named)
    named = named.where(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("__doc"))
    kept = docs.join(named.distinct() if again else named, F.col("doc_id").eqNullSafe(F.col("__doc"))).drop("__doc")
    return kept.withColumn("__text", F.xxhash64("text")).dropDuplicates(["doc_id", "__text"]).drop("__text") if again else kept
