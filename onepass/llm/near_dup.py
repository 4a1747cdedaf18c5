"""Near-duplicate documents by a chosen-path set similarity join.

A document is its set of distinct 5-word shingles (64-bit hashes).  Documents
with equal sets are one class from the start.  Each class has a signature of
minwise tokens.  In each of ``trees`` independent trees, a class follows the
branches named by the tokens at a node's chosen positions; a node that few
classes reach is compared exhaustively, a larger one branches further, on four
thirds of a position on average, so that pairs below 0.75 die out.  A pair of
similarity 0.75 stays together on one chosen token with probability 0.75, so 16
trees miss it at the first level with probability 0.25 ** 16.

What is compared in a node is the signatures; pairs that agree on at least
``SCREEN`` of the positions (4 standard deviations below 0.75) are likely.  Each
node offers likely pairs enough to connect them all; these join classes to
families, so that every likely pair of any node lies within one.  The classes
of a first-level node are shuffled once and its branches grown within the task;
only a node above ``HEAVY`` classes branches over the cluster, a level a time.
A node above ``LIMIT`` classes is first compared with a few pivots, which makes
a group of copies one set; what stays outside the largest set is compared with
all, or, where that is too many, branches on.

Each family is then compared on full sets, in descending order of agreement
and only across what is not linked yet, in blocks of bounded size; a family
above a block first has its offered pairs confirmed, so that blocks of one
component need not meet.  So a group of thousands of copies costs work in
proportion to its size, no pairs of a group are listed, and no link between
components is lost.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import text as tx
from .components import connected
from .store import Tables

WORDS, SIZE, TREES, LIMIT, SCREEN = 5, 128, 16, 1024, 0.60
#: Nodes up to this size are branched further within a task; larger ones over the cluster, a level a time.
HEAVY = 32768
#: Members that a node above ``LIMIT`` is compared with before it branches.
PIVOTS = 4
#: Members of a block of a family.
BLOCK = 2048
MAX_DEPTH = 40
U = np.uint64
FACTORS = np.random.default_rng(7).integers(0, 1 << 63, SIZE, dtype=np.uint64) * U(2) + U(1)
#: ``path`` has the minwise tokens that the trees begin with; of all tokens the last byte is kept in ``sig``.
SKETCH = "row_id long, mark long, n_shingles long, cls binary, path array<int>, sig binary"


def shingle_sets(col: pa.Array, k: int = WORDS) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each chunk of texts: all their distinct shingles, text after text, and where each text's begin."""
    for w in tx.each_chunk(col, tx.LOWER):
        h = w.hashes()
        g, counts = tx.grams(h, k), w.counts()
        sets = []
        for d in np.arange(len(counts)):
            a, n = w.of[d], counts[d]
            if n >= k:
                sets.append(np.unique(g[a : a + n - k + 1]))
            elif n:
                sets.append(tx.mix(np.array([(h[a : a + n] * tx.ODD[k : k + n]).sum() + U(n)], U)))
            else:
                sets.append(h[:0])
        yield np.concatenate([h[:0], *sets]), np.cumsum([0, *map(len, sets)])


def _sketch(trees: int):
    def run(batches):
        for b in batches:
            ids, out = b.column(0), 0
            for flat, at in shingle_sets(b.column(2)):
                n = np.diff(at)
                full = np.flatnonzero(n)
                sig = np.full((len(n), SIZE), -1, np.int32)
                digest = np.zeros((len(n), 2), U)
                if len(full):
                    where = at[full]
                    for i in range(SIZE):
                        sig[full, i] = np.minimum.reduceat(((flat * FACTORS[i]) >> U(32)).astype(np.uint32), where).view(np.int32)
                    for i in range(2):
                        digest[full, i] = np.add.reduceat(tx.mix(flat ^ tx.ODD[40 + i]), where) + n[full].astype(U)
                yield pa.RecordBatch.from_arrays(
                    [
                        ids.slice(out, len(n)),
                        b.column(1).slice(out, len(n)),
                        pa.array(n.astype(np.int64)),
                        pa.array([x.tobytes() for x in digest], pa.binary()),
                        pa.ListArray.from_arrays(pa.array(np.arange(0, len(n) * trees + 1, trees, dtype=np.int32)), pa.array(sig[:, :trees].ravel())),
                        pa.array([x.tobytes() for x in sig.astype(np.uint8)], pa.binary()),
                    ],
                    names=["row_id", "mark", "n_shingles", "cls", "path", "sig"],
                )
                out += len(n)

    return run


def _runs(batches) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """A partition that is sorted by ``node``, in tables of whole nodes, each with the places where its nodes begin and its end."""
    held: list[pa.RecordBatch] = []

    def table():
        t = pa.Table.from_batches(held).combine_chunks()
        node = t.column("node").to_numpy()
        return t, np.concatenate([[0], np.flatnonzero(node[1:] != node[:-1]) + 1, [len(node)]])

    for b in batches:
        if not b.num_rows:
            continue
        node = b.column("node").to_numpy(zero_copy_only=False)
        # Rows up to the last change of node are whole nodes.
        new = np.flatnonzero(node[1:] != node[:-1])
        cut = int(new[-1]) + 1 if len(new) else 0
        if not cut and held and held[-1].column("node")[-1].as_py() != node[0]:
            yield table()
            held = []
        elif cut:
            held.append(b.slice(0, cut))
            yield table()
            held = []
        held.append(b.slice(cut))
    if held:
        yield table()


def _bytes(col, n: int) -> np.ndarray:
    return np.frombuffer(b"".join(col.to_pylist()), np.uint8).reshape(n, SIZE)


def _likeness(sig: np.ndarray, size: np.ndarray, i: int) -> np.ndarray:
    """Share of positions (rows of ``sig``) on which each signature agrees with the ``i``-th; 0 where the sizes rule the pair out."""
    s = (sig == sig[:, i : i + 1]).sum(axis=0, dtype=np.uint8) / SIZE
    s[np.minimum(size, size[i]) < 0.75 * np.maximum(size, size[i])] = 0
    return s


class _Kin:
    """Disjoint sets of a node's members."""

    def __init__(self, label: np.ndarray):
        first, place = np.unique(label, return_index=True, return_inverse=True)[1:]
        self.parent = first[place]

    def roots(self, at: np.ndarray) -> np.ndarray:
        r = self.parent[at]
        while not np.array_equal(up := self.parent[r], r):
            r = up
        self.parent[at] = r
        return r

    def join(self, i: int, j: int) -> bool:
        i, j = self.roots(np.array([i, j])).tolist()
        self.parent[max(i, j)] = min(i, j)
        return i != j


def _tree(sig: np.ndarray, size: np.ndarray, at: np.ndarray, kin: _Kin) -> list[tuple[int, int]]:
    """A maximum spanning forest of the likely pairs among ``at``, by Prim's algorithm, a row of agreements at a time."""
    s, z, n = np.ascontiguousarray(sig[:, at]), size[at], len(at)
    best, link, free = np.full(n, -1.0), np.zeros(n, int), np.ones(n, bool)
    i, out = 0, []
    for _ in range(n - 1):
        free[i] = False
        like = _likeness(s, z, i)
        better = like > best
        best[better], link[better] = like[better], i
        i = int(np.argmax(np.where(free, best, -2.0)))
        if best[i] >= SCREEN and kin.join(int(at[i]), int(at[link[i]])):
            out.append((int(at[i]), int(at[link[i]])))
    return out


def _outside(sig: np.ndarray, size: np.ndarray, at: np.ndarray, few: np.ndarray, kin: _Kin) -> list[tuple[int, int]]:
    """Likely pairs, as few as join them, of those in ``few`` with all of ``at``: the best of each set first."""
    s, z, found = np.ascontiguousarray(sig[:, at]), size[at], []
    for i in few.tolist():
        r = kin.roots(at)
        like = _likeness(s, z, i)
        likely = np.flatnonzero((like >= SCREEN) & (r != r[i]))
        likely = likely[np.argsort(-like[likely], kind="stable")]
        likely = likely[np.unique(r[likely], return_index=True)[1]]
        found += [(-like[j], int(at[i]), int(at[j])) for j in likely.tolist()]
    return [(i, j) for _, i, j in sorted(found) if kin.join(i, j)]


def grow(sig: np.ndarray, size: np.ndarray, label: np.ndarray, seed: int) -> list[tuple[int, int]]:
    """Pairs that connect all likely pairs which meet in a tree below one node.

    ``sig`` has a column for each member; members of equal ``label`` are connected from the start.
    """
    kin, out = _Kin(label), []
    todo = [(np.arange(len(size)), U(seed & (1 << 64) - 1), 0)]
    while todo:
        at, seed, depth = todo.pop()
        for k in range(PIVOTS + 1):
            roots, sizes = np.unique(kin.roots(at), return_counts=True)
            if len(roots) == 1 or len(at) <= LIMIT or k == PIVOTS:
                break
            # The first pivot is any member, the others are not of the largest set.
            r = kin.roots(at)
            apart = np.flatnonzero(r != roots[np.argmax(sizes)]) if k else np.arange(len(at))
            i = int(apart[int(tx.mix(np.array([seed + U(k)]))[0] % U(len(apart)))])
            like = _likeness(np.ascontiguousarray(sig[:, at]), size[at], i)
            for j in np.flatnonzero((like >= SCREEN) & (r != r[i])).tolist():
                if kin.join(int(at[i]), int(at[j])):
                    out.append((int(at[i]), int(at[j])))
        if len(roots) == 1:
            continue
        few = np.flatnonzero(kin.roots(at) != roots[np.argmax(sizes)])
        if len(at) <= LIMIT or depth == MAX_DEPTH:
            out += _tree(sig, size, at, kin)
        elif len(few) <= LIMIT:
            out += _outside(sig, size, at, few, kin)
        else:
            # Four thirds of a position on average: pairs below 0.75 die out, others live on in some tree.
            draw = [int(x) for x in tx.mix(seed + np.arange(11, 14, dtype=U))]
            for place in {x % SIZE for x in draw[: 2 if draw[2] % 3 == 0 else 1]}:
                token = sig[place, at]
                for v in np.unique(token).tolist():
                    child = at[token == v]
                    if len(child) > 1:
                        todo.append((child, tx.mix(np.array([seed + U(place * 256 + v + 1)]))[0], depth + 1))
    return out


def _grow(batches):
    """Likely pairs, as few as connect them, of each node."""
    for t, cuts in _runs(batches):
        n = t.num_rows
        sig, size = _bytes(t.column("sig"), n), t.column("n_shingles").to_numpy().astype(float)
        node, kin = t.column("node").to_numpy(), t.column("kin").to_numpy()
        a, b = cuts[:-1], cuts[1:]
        # Most nodes are of two members.
        two = a[b - a == 2]
        small, large = np.minimum(size[two], size[two + 1]), np.maximum(size[two], size[two + 1])
        ok = ((sig[two] == sig[two + 1]).sum(axis=1) / SIZE >= SCREEN) & (kin[two] != kin[two + 1]) & (small >= 0.75 * large)
        pairs = [(i, i + 1) for i in two[ok].tolist()]
        for i, j in zip(a[b - a > 2].tolist(), b[b - a > 2].tolist()):
            pairs += [(i + x, i + y) for x, y in grow(np.ascontiguousarray(sig[i:j].T), size[i:j], kin[i:j], int(node[i]))]
        if pairs:
            cls = t.column("cls").combine_chunks()
            yield pa.RecordBatch.from_arrays([cls.take(pa.array([p[k] for p in pairs])) for k in (0, 1)], names=["a", "b"])


def _across(batches):
    """Of each block of a family: pairs of different components that are confirmed on full sets, as few as join them."""
    for t in (t.slice(i, j - i) for t, cuts in _runs(batches) for i, j in zip(cuts[:-1].tolist(), cuts[1:].tolist())):
        n = t.num_rows
        sig, size = np.ascontiguousarray(_bytes(t.column("sig"), n).T), t.column("n_shingles").to_numpy().astype(float)
        root = np.unique(np.array(t.column("comp").to_pylist(), object), return_inverse=True)[1]
        sets = [flat[at[i] : at[i + 1]] for flat, at in shingle_sets(t.column("body").combine_chunks()) for i in range(len(at) - 1)]
        links = []
        for i in range(n):
            if (root == root[0]).all():
                break
            s = _likeness(sig, size, i)
            s[: i + 1] = 0
            for j in sorted(np.flatnonzero((s >= SCREEN) & (root != root[i])).tolist(), key=lambda j: -s[j]):
                if root[i] != root[j] and similar(sets[i], sets[j]):
                    root[root == root[j]] = root[i]
                    links.append((i, j))
        if links:
            cls = t.column("cls")
            a, b = (cls.take(pa.array([p[k] for p in links])).combine_chunks() for k in (0, 1))
            yield pa.RecordBatch.from_arrays([a, b], names=["a", "b"])


def similar(p: np.ndarray, q: np.ndarray) -> bool:
    """Whether two sets, sorted and without repeats, have a similarity of at least 0.75; empty ones do not."""
    small, large = (p, q) if len(p) <= len(q) else (q, p)
    if not len(small) or 100 * len(small) < 75 * len(large):
        return False
    at = np.minimum(np.searchsorted(large, small), len(large) - 1)
    both = int((large[at] == small).sum())
    return 100 * both >= 75 * (len(p) + len(q) - both)


def _confirm(batches):
    """Pairs whose full shingle sets have a similarity of at least 0.75."""
    for b in batches:
        sets: dict[bytes, np.ndarray] = {}
        for key, text in (("a", "text_a"), ("b", "text_b")):
            keys = b.column(key).to_pylist()
            place = {x: i for i, x in enumerate(keys)}
            wanted = [x for x in place if x not in sets]
            got = iter(wanted)
            for flat, at in shingle_sets(b.column(text).take(pa.array([place[x] for x in wanted], pa.int64()))):
                for i in range(len(at) - 1):
                    sets[next(got)] = flat[at[i] : at[i + 1]]
        ok = [similar(sets[x], sets[y]) for x, y in zip(b.column("a").to_pylist(), b.column("b").to_pylist())]
        yield pa.RecordBatch.from_arrays([b.column("a"), b.column("b"), pa.array(ok, pa.bool_())], names=["a", "b", "ok"])


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", trees: int = TREES) -> DataFrame:
    """``(doc_id, n_shingles, component_id, kept)``, a row for each row of ``docs``.

    Null or blank texts have no shingles and are linked with nothing.  Rows
    that repeat a ``doc_id`` are compared like others.  A null ``doc_id`` is
    never the smallest; a component of null ids alone has a null id, and its
    rows are kept.  Other columns of ``docs`` are not read.  An empty table
    gives an empty result.  ``trees`` is at most ``SIZE``.
    """
    tables = Tables(docs.sparkSession)
    rows = docs.select(F.col(id_col).cast("long").alias("row_id"), F.xxhash64(text_col).alias("mark"), F.col(text_col).alias("body"))
    sketch = tables.save(rows.mapInArrow(_sketch(trees), SKETCH))
    one = F.min(F.struct(F.col("row_id").isNull().alias("no_id"), "row_id", "mark")).alias("one")
    classes = tables.save(sketch.filter("n_shingles > 0").groupBy("cls").agg(F.first("n_shingles").alias("n_shingles"), F.first("path").alias("path"), F.first("sig").alias("sig"), one))
    roots = connected(tables, _links(tables, rows, classes, trees)).withColumnRenamed("node", "cls")
    ids = classes.select("cls", F.col("one.row_id").alias("first_id")).join(roots, "cls", "left").select("cls", "first_id", F.coalesce("root", "cls").alias("root"))
    least = ids.groupBy("root").agg(F.min("first_id").alias("component_id"))
    named = ids.join(least, "root").select("cls", "component_id")
    linked = sketch.filter("n_shingles > 0").select("row_id", "n_shingles", "cls").join(named, "cls").select("row_id", "n_shingles", "component_id")
    alone = sketch.filter("n_shingles = 0").select("row_id", "n_shingles", F.col("row_id").alias("component_id"))
    out = linked.unionByName(alone).select(F.col("row_id").alias(id_col), "n_shingles", "component_id", F.col("row_id").eqNullSafe(F.col("component_id")).alias("kept"))
    return tables.finish(out)


def _links(tables: Tables, rows: DataFrame, classes: DataFrame, trees: int) -> DataFrame:
    """Confirmed pairs, enough to connect whatever is similar."""
    light = classes.select("cls", "n_shingles", "sig")
    offered = _offers(tables, classes, light, trees)
    family = connected(tables, offered).select(F.col("node").alias("cls"), F.col("root").alias("family"))
    sizes = family.groupBy("family").agg(F.count("*").alias("members"))
    sized = tables.save(family.join(sizes, "family"))
    big = sized.filter(F.col("members") > BLOCK)
    blocks = sized.filter(F.col("members") <= BLOCK).select(F.xxhash64("family").alias("node"), "cls", F.col("cls").alias("comp"))
    confirmed: list[DataFrame] = []
    if not big.isEmpty():
        mine = offered.join(big.select(F.col("cls").alias("a")), "a", "left_semi").select("a", "b").distinct()
        confirmed.append(tables.save(_confirmed(mine, _bodies(tables, rows, classes, mine.select(F.explode(F.array("a", "b")).alias("cls")).distinct()))))
        blocks = blocks.union(_blocks(_labelled(big, connected(tables, confirmed[0]), "comp")))
        blocks = tables.save(blocks)
    body = _bodies(tables, rows, classes, blocks.select("cls") if big.isEmpty() else blocks.select("cls").distinct())
    confirmed.append(tables.save(_dealt(blocks.join(light, "cls").join(body, "cls")).mapInArrow(_across, "a binary, b binary")))
    return _all(confirmed)


def _offers(tables: Tables, classes: DataFrame, light: DataFrame, trees: int) -> DataFrame:
    """Likely pairs that connect what meets in the nodes of the trees."""

    def populated(paths: DataFrame) -> DataFrame:
        """Nodes that are worth comparing, with their sizes."""
        met = paths.groupBy("node").agg(F.count("*").alias("members"), F.min("kin").alias("lo"), F.max("kin").alias("hi"))
        return paths.join(met.filter("lo <> hi").select("node", "members"), "node")

    first = F.explode(F.array(*(F.xxhash64(F.lit(t), F.element_at("path", F.lit(t))) for t in range(1, trees + 1))))
    level = tables.save(populated(classes.select(first.alias("node"), "cls", F.xxhash64("cls").alias("kin"))))
    small, out = [level.filter(F.col("members") <= HEAVY)], []
    large = level.filter(F.col("members") > HEAVY)
    for _ in range(MAX_DEPTH):
        if large.isEmpty():
            break
        # What is too large for a task may hold a group of copies: all are compared with a pivot, and families grow.
        pivots = large.groupBy("node").agg(F.min_by("cls", F.xxhash64("cls", "node")).alias("pivot"))
        near = large.join(pivots, "node").select("node", F.col("pivot").alias("a"), F.col("cls").alias("b")).filter("a <> b")
        out.append(tables.save(_likely(near, light).select("a", "b").distinct()))
        large = tables.save(_labelled(large.drop("kin"), connected(tables, _all(out)), "kin").withColumn("kin", F.xxhash64("kin")))
        # Four thirds of a position on average: pairs below 0.75 die out, others live on in some tree.
        one, other = (F.pmod(F.xxhash64("node", F.lit(k)), F.lit(SIZE)).cast("int") + 1 for k in range(2))
        chosen = F.array_distinct(F.when(F.pmod(F.xxhash64("node", F.lit(2)), F.lit(3)) == 0, F.array(one, other)).otherwise(F.array(one)))
        mixed = large.groupBy("node").agg(F.min("kin").alias("lo"), F.max("kin").alias("hi")).filter("lo <> hi").select("node")
        branched = large.join(mixed, "node").join(light, "cls").select("node", "cls", "kin", "sig", F.explode(chosen).alias("place"))
        level = tables.save(populated(branched.select(F.xxhash64("node", "place", F.substring("sig", F.col("place"), F.lit(1))).alias("node"), "cls", "kin")))
        small.append(level.filter(F.col("members") <= HEAVY))
        large = level.filter(F.col("members") > HEAVY)
    else:
        # What MAX_DEPTH levels have not split is compared in blocks.
        rest = large.select(F.col("node").alias("family"), "cls", "members", "kin", F.col("cls").alias("comp"))
        small.append(_blocks(rest).select("node", "cls", F.xxhash64("comp").alias("kin")))
    nodes = _all([x.select("node", "cls", "kin") for x in small])
    out.append(tables.save(_dealt(nodes.join(light, "cls")).mapInArrow(_grow, "a binary, b binary")))
    return _all(out)


def _labelled(rows: DataFrame, roots: DataFrame, name: str) -> DataFrame:
    """``rows`` with the root of each class, or the class itself."""
    roots = roots.select(F.col("node").alias("cls"), "root")
    return rows.join(roots, "cls", "left").withColumn(name, F.coalesce("root", "cls")).drop("root")


def _all(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def _dealt(nodes: DataFrame) -> DataFrame:
    return nodes.repartition(F.col("node")).sortWithinPartitions("node", "cls")


def _agreeing(batches):
    for b in batches:
        n = b.num_rows
        x, y = (_bytes(b.column(k), n) for k in ("sig_a", "sig_b"))
        ok = pa.array((x == y).mean(axis=1) >= SCREEN)
        yield pa.RecordBatch.from_arrays([b.column(k).filter(ok) for k in ("node", "a", "b")], names=["node", "a", "b"])


def _likely(pairs: DataFrame, light: DataFrame) -> DataFrame:
    """Pairs ``(node, a, b)`` whose signatures agree on enough positions."""
    a = light.select(F.col("cls").alias("a"), F.col("sig").alias("sig_a"))
    b = light.select(F.col("cls").alias("b"), F.col("sig").alias("sig_b"))
    return pairs.join(a, "a").join(b, "b").select("node", "a", "b", "sig_a", "sig_b").mapInArrow(_agreeing, "node long, a binary, b binary")


def _blocks(members: DataFrame, width: int = BLOCK) -> DataFrame:
    """All pairs of a family's members, as nodes ``(node, cls, comp)`` of one or two blocks each.

    A component is kept together as far as a block holds it, and two blocks of one component are not paired.
    """
    parts = F.ceil(F.col("members") / width)
    dealt = members.withColumn("part", F.pmod(F.xxhash64("comp"), parts))
    sizes = dealt.groupBy("family", "part").agg(F.count("*").alias("n"), F.when(F.min("comp") == F.max("comp"), F.min("comp")).alias("only"))
    dealt = dealt.join(sizes.select("family", "part", "n"), ["family", "part"]).withColumn("block", F.struct("part", F.pmod(F.xxhash64("cls"), F.ceil(F.col("n") / width)).alias("sub")))
    named = sizes.select("family", "only", F.explode(F.transform(F.sequence(F.lit(0).cast("long"), F.ceil(F.col("n") / width) - 1), lambda k: F.struct(F.col("part"), k.alias("sub")))).alias("other"))
    mine = dealt.select("family", "cls", "comp", "block")
    met = mine.join(named, "family").filter("only is null or only <> comp")
    own = met.select(F.xxhash64("family", F.least("block", "other"), F.greatest("block", "other")).alias("node"), "cls", "comp", "block", "family", "other")
    # The other side of each pair of blocks takes part too, where its blocks are all of one component.
    back = own.select("node", "family", F.col("other").alias("block")).distinct().join(mine, ["family", "block"]).select("node", "cls", "comp")
    return own.select("node", "cls", "comp").union(back).distinct()


def _bodies(tables: Tables, rows: DataFrame, classes: DataFrame, wanted: DataFrame) -> DataFrame:
    """``(cls, body)``: one text of each class in ``wanted(cls)``, whose rows are distinct."""
    ids = tables.save(classes.select("cls", F.coalesce("one.row_id", F.lit(-1)).alias("row_id"), "one.mark").join(wanted, "cls", "left_semi"))
    n = ids.count()
    # A list of ids is broadcast only where it is small; else both sides are shuffled by id.
    side = F.broadcast(ids) if n * 32 <= 8 << 20 else ids
    texts = rows.withColumn("row_id", F.coalesce("row_id", F.lit(-1))).join(side, ["row_id", "mark"]).select("cls", "body")
    return tables.save(texts.groupBy("cls").agg(F.first("body").alias("body")))


def _confirmed(pairs: DataFrame, body: DataFrame) -> DataFrame:
    a = body.select(F.col("cls").alias("a"), F.col("body").alias("text_a"))
    b = body.select(F.col("cls").alias("b"), F.col("body").alias("text_b"))
    met = pairs.join(a, "a").join(b, "b").select("a", "b", "text_a", "text_b")
    return met.mapInArrow(_confirm, "a binary, b binary, ok boolean").filter("ok").select("a", "b").distinct()
