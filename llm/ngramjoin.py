"""N-gram Jaccard join by count-vector R-trees.

A text is the set of its distinct 4-word shingles.  Hashing shingles into G groups makes it a point of G counts;
the overlap of two sets is at most the sum of coordinate minima of their points, and that of anything below two
R-tree nodes at most the sum of minima of their upper corners.  Nodes and points that cannot reach the overlap
that the threshold asks for are cut; surviving pairs are verified on the sets.

One tree over all texts would have boxes too wide to cut anything (counts of unrelated prose differ little in each
of many coordinates), so texts are first dealt to a forest, exactly: sets that are similar enough differ in at most
d shingles, so of more than d hash groups some hold the same shingles in both, and a name of that group's content
brings the two texts into one tree.  With m groups more, similar sets share more than m names, so each text leaves out
its m most frequent ones: texts that have only a common passage or two share few and frequent names, and would
otherwise hang most of a large table together in one tree.  Equal sets are one point from the start.  Inside a tree, pairs that are
linked already through others are not looked at again, so a group of thousands of near copies costs a few
comparisons a text, not all pairs.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .bytekit import Rolling, byte_symbols, chunks, lower_ascii, mix, word_bounds
from .common import connected, forest, keep, map_arrow, table

NUM, DEN = 85, 100
WORDS = 4
GROUPS = 64
LEAF = 16
CLASS_BITS = 6
#: Groups more than needed that small sets are cut into (at most as many as they need).
SPARE = 16
#: Shingles of the texts in one tree at most (one text may pass it); larger candidate groups are cut into tiles.
TILE = 3_000_000


# ---- sets and names --------------------------------------------------------------------------------------------


def shingle_sets(data: np.ndarray, offsets: np.ndarray, words: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of a chunk's texts, ascending inside each text, and their bounds (rows + 1).

    Words are lower-cased A-Z; a text with fewer words than a shingle has its whole sequence as one.
    """
    n = len(offsets) - 1
    low = lower_ascii(data)
    s, e, first = word_bounds(low, offsets)
    if not len(s):
        return np.zeros(0, np.uint64), np.zeros(n + 1, np.int64)
    roll = Rolling(Rolling(byte_symbols(low)).at(s, e))
    count = np.diff(first)
    per_row = np.where(count == 0, 0, np.maximum(count - words + 1, 1))
    row = np.repeat(np.arange(n), per_row)
    start = first[:-1][row] + np.arange(len(row)) - np.repeat(np.cumsum(per_row) - per_row, per_row)
    h = roll.at(start, np.minimum(start + words, first[1:][row]))
    order = np.lexsort((h, row))
    h, row = h[order], row[order]
    new = np.r_[True, (h[1:] != h[:-1]) | (row[1:] != row[:-1])]
    h, row = h[new], row[new]
    return h, np.searchsorted(row, np.arange(n + 1))


@lru_cache(maxsize=4)
def size_classes(num: int, den: int, top: int = 1 << 31) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Lower bounds of the classes of set sizes, the number of names a set gives there, and of groups it is cut into.

    A pair belongs to the class of its smaller set.  With a <= b, num * union <= den * intersection bounds the
    symmetric difference by (den - num) / (den + num) * (a + b).
    """
    lows, names, groups = [], [], []
    lo = 1
    while lo < top:
        hi = lo if lo <= 12 else int(lo * 1.5)
        d = (den - num) * (hi + hi * den // num) // (den + num)
        lows.append(lo)
        names.append(d + 1)
        groups.append(d + 1 + max((d + 1) * 3 // 20, min(d + 1, SPARE)))
        lo = hi + 1
    return np.array(lows), np.array(names), np.array(groups)


def content_names(h: np.ndarray, bounds: np.ndarray, num: int, den: int, every: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """(row, name) of the group contents by which similar sets meet; a name's last CLASS_BITS bits are its size class.

    In a class with m more groups than names, similar sets agree on more than m groups, so each may leave out its m
    smallest groups (ties by content): the largest group they agree on is left out by neither.  With `every`, nothing
    is left out yet: any m names of a set in that class may go, if all sets go by one order of names.
    """
    lows, n_names, n_groups = size_classes(num, den)
    size = np.diff(bounds)
    row = np.repeat(np.arange(len(size)), size)
    own = np.searchsorted(lows, size, side="right") - 1
    low = np.searchsorted(lows, -(-size * num // den), side="right") - 1
    out_rows, out_names = [], []
    for step in range(len(lows)):
        c = own - step
        use = (size > 0) & (c >= np.maximum(low, 0)) & (c >= 0)
        if not use.any():
            break
        of = use[row]
        r, x = row[of], h[of]
        k = n_groups[np.maximum(c, 0)]
        g = ((x >> np.uint64(13)) % k[r].astype(np.uint64)).astype(np.int64)
        start = np.where(use, k, 0)
        start = np.cumsum(start) - start
        cell = start[r] + g
        order = np.argsort(cell, kind="stable")
        cell, x = cell[order], x[order]
        heads = np.flatnonzero(np.r_[True, cell[1:] != cell[:-1]])
        total = int(np.where(use, k, 0).sum())
        sums, sizes = np.zeros(total, np.uint64), np.zeros(total, np.int64)
        sums[cell[heads]] = np.add.reduceat(mix(x), heads)
        sizes[cell[heads]] = np.diff(np.append(heads, len(cell)))
        owner = np.repeat(np.arange(len(size)), np.where(use, k, 0))
        group = np.arange(total) - start[owner]
        order = np.lexsort((sums, -sizes, owner))
        rank = np.empty(total, np.int64)
        rank[order] = np.arange(total) - start[owner[order]]
        emit = np.ones(total, bool) if every else rank < n_names[np.maximum(c, 0)][owner]
        salt = mix((c[owner].astype(np.uint64) << np.uint64(34)) + group.astype(np.uint64))
        out_rows.append(owner[emit])
        out_names.append((mix(sums[emit] ^ salt[emit]) & ~np.uint64((1 << CLASS_BITS) - 1)) | c[owner[emit]].astype(np.uint64))
    if not out_rows:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    return np.concatenate(out_rows), np.concatenate(out_names)


def set_names(h: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit names of each whole set (0 for the empty set)."""
    out = []
    for seed in (0, 0x5851F42D4C957F2D):
        p = np.append(np.uint64(0), np.cumsum(mix(h ^ np.uint64(seed))))
        out.append((p[bounds[1:]] - p[bounds[:-1]]).view(np.int64))
    return out[0], out[1]


# ---- the tree --------------------------------------------------------------------------------------------------


class Linker:
    """Links of one group of texts: R-trees over their count points, joined under union-find."""

    def __init__(self, sets: list[np.ndarray], side: np.ndarray, part: np.ndarray, num: int, den: int):
        """side: 0/1 tile of each text, -1 to compare all; part: texts with equal parts are linked already."""
        self.sets, self.num, self.den, self.edges = sets, num, den, []
        self.size = np.array([len(s) for s in sets])
        self.points = np.stack([np.bincount((s % np.uint64(GROUPS)).astype(np.int64), minlength=GROUPS) for s in sets])
        _, self.part = np.unique(part, return_inverse=True)
        order = np.argsort(self.part, kind="stable")
        self.members = np.split(order, np.flatnonzero(np.diff(self.part[order])) + 1)
        if (side < 0).all():
            root = self.node(np.arange(len(sets)))
            self.join(root, root)
        else:
            self.join(self.node(np.flatnonzero(side == 0)), self.node(np.flatnonzero(side == 1)))

    def node(self, ids: np.ndarray) -> tuple:
        """(ids, upper corner, least size, largest size, children): split at the median of the widest coordinate."""
        v = self.points[ids]
        box = (ids, v.max(0) if len(ids) else np.zeros(GROUPS), self.size[ids].min(initial=1 << 60), self.size[ids].max(initial=0))
        if len(ids) <= LEAF:
            return (*box, None)
        by = self.size[ids] if box[3] * self.num > box[2] * self.den else v[:, np.argmax(v.max(0) - v.min(0))]
        order = ids[np.argsort(by, kind="stable")]
        half = len(ids) // 2
        return (*box, (self.node(order[:half]), self.node(order[half:])))

    def need(self, total: np.ndarray | int) -> np.ndarray | int:
        """The least overlap of two sets with so many shingles in all."""
        return -(-self.num * total // (self.num + self.den))

    def join(self, a: tuple, b: tuple) -> None:
        stack = [(a, b)]
        while stack:
            a, b = stack.pop()
            if not len(a[0]) or not len(b[0]):
                continue
            if a[3] * self.den < b[2] * self.num or b[3] * self.den < a[2] * self.num:
                continue
            if np.minimum(a[1], b[1]).sum() < self.need(a[2] + b[2]):
                continue
            pa_, pb = self.part[a[0]], self.part[b[0]]
            if pa_.min() == pa_.max() == pb.min() == pb.max():
                continue
            if a is b and a[4]:
                x, y = a[4]
                stack += [(x, y), (y, y), (x, x)]
            elif a[4] and (not b[4] or len(a[0]) >= len(b[0])):
                stack += [(x, b) for x in a[4]]
            elif b[4]:
                stack += [(a, x) for x in b[4]]
            else:
                self.leaves(a[0], b[0])

    def leaves(self, a: np.ndarray, b: np.ndarray) -> None:
        most = np.minimum(self.points[a][:, None, :], self.points[b][None, :, :]).sum(2)
        total = self.size[a][:, None] + self.size[b][None, :]
        good = (most >= self.need(total)) & (self.part[a][:, None] != self.part[b][None, :])
        for i, j in zip(*np.nonzero(good)):
            x, y = int(a[i]), int(b[j])
            if self.part[x] == self.part[y]:
                continue
            both = len(np.intersect1d(self.sets[x], self.sets[y], assume_unique=True))
            if both and self.den * both >= self.num * (self.size[x] + self.size[y] - both):
                self.edges.append((x, y))
                self.unite(self.part[x], self.part[y])

    def unite(self, x: int, y: int) -> None:
        """The smaller part takes the larger one's label, so a text changes its label a logarithm of times."""
        if len(self.members[x]) < len(self.members[y]):
            x, y = y, x
        self.part[self.members[y]] = x
        self.members[x], self.members[y] = np.concatenate([self.members[x], self.members[y]]), self.members[y][:0]


# ---- operators -------------------------------------------------------------------------------------------------


def _describe(docs: DataFrame, words: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for start, stop, data, offsets in chunks(b.column("text")):
                h, bounds = shingle_sets(data, offsets, words)
                one, two = set_names(h, bounds)
                cols = [b.column("doc").slice(start, stop - start), pa.array(np.diff(bounds)), pa.array(one), pa.array(two)]
                yield pa.RecordBatch.from_arrays(cols, ["doc", "n", "one", "two"])

    return map_arrow(docs, run, "doc bigint, n bigint, one bigint, two bigint")


def _meetings(docs: DataFrame, words: int, num: int, den: int) -> DataFrame:
    """(name, doc): by which group contents each text may meet others; of a batch's equal sets one text names them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            seen = np.zeros((0, 2), np.int64)
            for start, stop, data, offsets in chunks(b.column("text")):
                h, bounds = shingle_sets(data, offsets, words)
                whole = np.concatenate([seen, np.stack(set_names(h, bounds), 1)])
                use = np.zeros(len(whole), bool)
                use[np.unique(whole, axis=0, return_index=True)[1]] = True
                seen, use = whole[use], use[len(seen) :]
                row, name = content_names(h, bounds, num, den, every=True)
                row, name = row[use[row]], name[use[row]]
                yield pa.RecordBatch.from_arrays([pa.array(name.view(np.int64)), pa.array(b.column("doc").to_numpy()[row + start])], ["name", "doc"])

    return map_arrow(docs, run, "name bigint, doc bigint")


def _rare(meetings: DataFrame, num: int, den: int) -> DataFrame:
    """Of (name, doc) rows those by which texts meet: names that several rows have, without each text's m most frequent of a class.

    Similar sets share more than m names of a class, and all texts go by one order of names, frequent ones first: the
    last name that two sets share has m shared ones before it in both, so neither leaves it out.
    """
    parts = int(meetings.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    _, names, groups = size_classes(num, den)
    spare = F.array(*[F.lit(int(x)) for x in groups - names])
    counted = meetings.repartition(parts, "name").withColumn("times", F.count("*").over(Window.partitionBy("name"))).where("times > 1")
    own = F.col("name").bitwiseAND((1 << CLASS_BITS) - 1).cast("int").alias("class")
    place = F.row_number().over(Window.partitionBy("doc", "class").orderBy(F.desc("times"), "name"))
    ranked = counted.select("name", "doc", "times", own).withColumn("place", place)
    return ranked.where(F.col("place") > spare[F.col("class")]).select("name", "doc")


def _stars(meetings: DataFrame) -> DataFrame:
    """Ties each text of a name to the smallest id of that name.  The ties of a pair are the same in all tasks, so they are counted once."""
    parts = int(meetings.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = meetings.repartition(parts, "name").sortWithinPartitions("name", "doc")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last_name = last_doc = None
        for b in batches:
            if not b.num_rows:
                continue
            name, doc = b.column("name").to_numpy(), b.column("doc").to_numpy()
            head = np.r_[True, name[1:] != name[:-1]]
            least = doc[np.flatnonzero(head)][np.cumsum(head) - 1]
            if last_name is not None and name[0] == last_name:
                least = np.where(name == last_name, last_doc, least)
            last_name, last_doc = name[-1], least[-1]
            use = least != doc
            pairs = np.unique(np.stack([least[use], doc[use]], 1), axis=0)
            yield pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], ["a", "b"])

    return map_arrow(rows, run, "a bigint, b bigint").distinct()


def _link(groups: DataFrame, words: int, num: int, den: int) -> DataFrame:
    """(a, b) links that connect each group of (tree, side, part, doc, text) rows as all its links would."""
    parts = int(groups.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = groups.select("tree", "side", "part", "doc", "text").repartition(parts, "tree").sortWithinPartitions("tree", "doc")

    def solve(held: list[tuple[int, int, int, np.ndarray]]) -> list[tuple[int, int]]:
        if len(held) < 2:
            return []
        side, part, doc = (np.array(x, np.int64) for x in list(zip(*held))[:3])
        return [(int(doc[i]), int(doc[j])) for i, j in Linker([h[3] for h in held], side, part, num, den).edges]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree, held = None, []
        for b in batches:
            trees, found = b.column("tree").to_pylist(), []
            meta = list(zip(*(b.column(c).to_pylist() for c in ("side", "part", "doc"))))
            for start, stop, data, offsets in chunks(b.column("text")):
                h, bounds = shingle_sets(data, offsets, words)
                for i in range(start, stop):
                    if trees[i] != tree:
                        found += solve(held)
                        tree, held = trees[i], []
                    held.append((*meta[i], h[bounds[i - start] : bounds[i - start + 1]].copy()))
            yield _pairs(found)
        yield _pairs(solve(held))

    return map_arrow(rows, lambda batches: forest(run(batches)), "a bigint, b bigint")


def _pairs(found: list[tuple[int, int]]) -> pa.RecordBatch:
    x = np.array(found, np.int64).reshape(-1, 2)
    return pa.RecordBatch.from_arrays([pa.array(x[:, 0]), pa.array(x[:, 1])], ["a", "b"])


def classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, num: int = NUM, den: int = DEN) -> DataFrame:
    """doc_id, n_shingles, component_id for every row of `docs`.

    Rows link when den * intersection >= num * union of their shingle sets; component_id is the smallest id that
    links reach.  Null or empty texts have the empty set and link with nothing.  Rows with one id are one text
    more of that id and share its component; a null id links with nothing and has a null component.  Other columns
    are not read.
    """
    d = docs.select(F.col(f"`{id_col}`").cast("bigint").alias("doc"), F.col(f"`{text_col}`").cast("string").alias("text"))
    known = d.where("doc is not null and text is not null")
    facts = keep(_describe(d, words), "facts")
    equal = facts.where("n > 0 and doc is not null").groupBy("one", "two").agg(F.min("doc").alias("rep"), F.max("n").alias("n"))
    equal = keep(equal, "equal")
    met = _stars(_rare(_meetings(known, words, num, den), num, den))
    # a set may be named in its batch by a copy, so each end stands for its sets' reps
    rep_of = keep(facts.where("n > 0 and doc is not null").join(equal, ["one", "two"]).select("doc", "rep").distinct(), "reps")
    met = met.join(rep_of.toDF("a", "x"), "a").join(rep_of.toDF("b", "y"), "b").select(F.col("x").alias("a"), F.col("y").alias("b"))
    trees = connected(met).withColumnRenamed("node", "doc").withColumnRenamed("component_id", "tree")
    sized = trees.join(equal.groupBy(F.col("rep").alias("doc")).agg(F.sum("n").alias("n")), "doc")
    # a large tree is cut by set size: bands in which, or next to which, all similar sizes lie, and parts of a band by hash
    band = F.floor(F.log(F.col("n").cast("double")) / F.log(F.lit(den / num)) - 1e-9).cast("int")
    large = sized.groupBy("tree").agg((F.sum("n") > TILE).alias("large"))
    sized = sized.join(large, "tree").withColumn("band", F.when(F.col("large"), band).otherwise(0))
    cuts = keep(sized.groupBy("tree", "band", "large").agg(F.ceil(F.sum("n") / TILE).cast("int").alias("tiles")), "tiles")
    dealt = sized.join(cuts.drop("large"), ["tree", "band"]).withColumn("tile", F.when(F.col("large"), F.pmod(F.xxhash64("doc"), F.col("tiles")).cast("int")).otherwise(0))
    dealt = keep(dealt.select("doc", "tree", "band", "tile", "large"), "trees")
    texts = known.join(dealt, "doc")
    name = lambda *c: F.xxhash64(*c)
    links = keep(_link(texts.select(name("tree", "band", "tile").alias("tree"), F.lit(-1).alias("side"), F.col("doc").alias("part"), "doc", "text"), words, num, den), "links")
    if cuts.where("large").limit(1).count():
        part = connected(links).withColumnRenamed("node", "doc").withColumnRenamed("component_id", "part")
        big = dealt.where("large").join(part, "doc", "left").withColumn("part", F.coalesce("part", "doc"))
        open_ = big.groupBy("tree").agg(F.min("part").alias("x"), F.max("part").alias("y")).where("x < y").select("tree")
        # tiles whose sizes can be similar: of the same band, or of neighbouring ones
        others = cuts.where("large").select("tree", F.explode(F.array(*[F.col("band") + d for d in (-1, 0, 1)])).alias("band"), F.col("band").alias("other_band"), F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)).alias("other"))
        pairs = big.join(open_, "tree", "left_semi").join(others, ["tree", "band"])
        pairs = pairs.where("other_band <> band or other <> tile")
        own, that = F.struct("band", "tile"), F.struct(F.col("other_band").alias("band"), F.col("other").alias("tile"))
        first = own < that
        low, high = F.when(first, own).otherwise(that), F.when(first, that).otherwise(own)
        pairs = pairs.select(name("tree", low, high).alias("tree"), F.when(first, 0).otherwise(1).alias("side"), "part", "doc")
        links = keep(links.unionByName(_link(known.join(pairs, "doc"), words, num, den)), "links")
    part = connected(links).withColumnRenamed("node", "rep")
    found = equal.select("one", "two", "rep").join(part, "rep", "left").select("one", "two", F.coalesce("component_id", "rep").alias("component_id"))
    same_id = found.join(facts.where("n > 0").select("doc", "one", "two"), ["one", "two"]).groupBy("doc").agg(F.min("component_id").alias("low"))
    out = facts.select("doc", "n").join(same_id, "doc", "left")
    return out.select(F.col("doc").alias("doc_id"), F.col("n").alias("n_shingles"), F.coalesce("low", "doc").alias("component_id"))


def first_of_each(docs: DataFrame, **options) -> DataFrame:
    """The rows of `docs` that are the smallest id of their class; all columns and repeated ids stay as they are.

    Null ids, null and empty texts link with nothing and stay; other columns may have any names.
    """
    columns, id_col = docs.columns, options.get("id_col", "doc_id")
    later = classes(docs, **options).where("doc_id is not null and doc_id <> component_id").select(F.col("doc_id").alias("id")).distinct()
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in columns]).alias("row"), F.col(f"`{id_col}`").cast("bigint").alias("id"))
    return rows.join(later, "id", "left_anti").select(*[F.col("row")[c].alias(c) for c in columns])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes(table(spark, sf_dir, "documents").select("doc_id", "text"))


SQL = rf"""
with recursive t as (select doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as w0 from documents),
w as (select doc_id, list_transform(w0, lambda x: translate(x, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')) as w from t),
s as (select distinct doc_id, hash(x) as s from (
  select doc_id, unnest(case when len(w) = 0 then [] when len(w) < {WORDS} then [array_to_string(w, ' ')]
    else list_transform(generate_series(1, len(w)::bigint - {WORDS - 1}), lambda i: array_to_string(w[i : i + {WORDS - 1}], ' ')) end) as x from w)),
n as (select doc_id, count(*) as n from s group by doc_id),
rare as (select s from s group by s having count(*) > 1),
p as (select a.doc_id as x, b.doc_id as y, count(*) as hits from s a join s b on a.s = b.s and a.doc_id <> b.doc_id
      where a.s in (select s from rare) group by all),
l as (select x, y from p join n a on a.doc_id = x join n b on b.doc_id = y where {DEN} * hits >= {NUM} * (a.n + b.n - hits)),
r as (select doc_id as node, doc_id as low from n union select l.y, r.low from r join l on l.x = r.node)
select w.doc_id, coalesce(n.n, 0)::bigint as n_shingles, coalesce(min(r.low), w.doc_id) as component_id
from w left join n using (doc_id) left join r on r.node = w.doc_id group by w.doc_id, n.n
"""
