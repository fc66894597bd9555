"""Exact Jaccard self join on word shingles with a count-vector R-tree.

Plan. (1) Texts are packed into compressed blocks; each text is a set of 64-bit shingle hashes. With tokens in one fixed global
order, two sets of similarity 0.8 share a token among the first ``n - ceil(0.8 n) + 1`` of each. The order
puts tokens that are frequent in a bounded sample of documents last; it only affects speed, any order is exact. Blocks
exchange their prefix tokens' hashes and learn which of them other documents hold. (2) Every set is a point: its tokens hashed
into groups (more for larger sets), the counts its coordinates. Per shared token, blocks send their points, points of one block
that may be similar first merged into a box (upper corner, sizes), so a token held by a third of all
documents costs a few boxes per block. An R-tree over a token's boxes is joined with itself: the overlap
of two boxes is at most the sum of the smaller upper corners, and pairs that cannot reach the needed overlap go. What is left links
documents into neighbourhoods; similar documents share one. (3) Each neighbourhood's sets meet in one
task, large ones dealt into pairs of tiles of bounded size, are joined by an R-tree over the points, and
verified on the sets; pairs already connected are skipped. (4) Components of verified links give the result.

Cost: linear in tokens up to (3); (3) grows with pairs of tiles inside one neighbourhood.
Defined cases: null or wordless texts have the empty set, ``n_shingles`` 0, no links; equal sets link;
repeated rows of a doc_id each get a row and act as one node; a null doc_id has a null
component and links nothing; an empty table gives no rows; columns besides doc_id and text are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridsubset.llm.blocks import LAST, Exchange, Texts, pack, runs, squash, squeeze, table_of, texts, unsquash, unsqueeze
from gridsubset.llm.components import components
from gridsubset.llm.grams import U, mix, sets_of, shingle_sets
from gridsubset.session import ship
from gridsubset.tables import bounded, cut, table

WORDS, SHARE = 5, 80
FANOUT, LEAF = 8, 16
#: Groups of a point by the size of its set; counts of finer groups add up to those of coarser ones.
SIZES, RESOLUTION = (400, 3000, 20_000), (64, 256, 1024, 4096)
GROUPS = RESOLUTION[0]
SAMPLE_DOCS, TILE, TILE_TOKENS = 4000, 1000, 1_000_000
DOCS_PER_RANGE, SENT_BYTES = 10_000, 8 << 20
FEW = 16


def frequent(docs: DataFrame, n_docs: int) -> tuple[np.ndarray, np.ndarray]:
    """(tokens, class): tokens seen twice or more in at most about SAMPLE_DOCS documents; class = bit length of the count."""
    step = max(1, n_docs // SAMPLE_DOCS)

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sets = shingle_sets(b.column("text"), WORDS)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([*sets, np.zeros(0, U)]).view(np.int64))], ["token"])

    some = docs.where(F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(step)) == 0).select("text").distinct()
    rows = some.mapInArrow(emit, "token long").groupBy("token").agg(F.count("*").alias("c")).where("c > 1").toArrow()
    token = rows.column("token").to_numpy().view(U)
    order = np.argsort(token)
    return token[order], np.ceil(np.log2(rows.column("c").to_numpy() + 1))[order].astype(np.uint8)


class Sets:
    """The shingle sets of one block and, for the first text of each equal set, the prefix tokens with their owners."""

    def __init__(self, x: Texts, known: np.ndarray, kind: np.ndarray):
        self.ids, self.sets = x.ids, sets_of(x.data, x.ends, WORDS)
        self.n = np.array([len(s) for s in self.sets], np.int64)
        self.k1 = np.array([s.sum(dtype=U) for s in self.sets], U)
        self.k2 = np.array([mix(s).sum(dtype=U) for s in self.sets], U)
        order = np.lexsort((self.ids, self.k2, self.k1, self.n))
        order = order[(self.n[order] > 0) & (self.ids[order] != LAST)]
        first = np.ones(len(order), bool)
        for v in (self.n, self.k1, self.k2):
            first[1:] &= v[order][1:] == v[order][:-1]
        first[1:] = ~first[1:]
        self.own = order[first]
        part = []
        for i in self.own:
            s = self.sets[i]
            keep = len(s) - -(-SHARE * len(s) // 100) + 1
            if len(known):
                c = known[j := np.minimum(np.searchsorted(known, s), len(known) - 1)] == s
                if c.any():
                    s = s[np.argsort(np.where(c, kind[j], 0), kind="stable")]
            part.append(s[:keep])
        self.tokens = np.concatenate([*part, np.zeros(0, U)])
        self.owner = np.repeat(self.own, [len(p) for p in part])

    def points(self, i: np.ndarray) -> Corners:
        kind = np.searchsorted(SIZES, self.n[i], "right")
        return Corners(kind, [np.bincount((self.sets[k] % U(RESOLUTION[c])).astype(np.int64), minlength=RESOLUTION[c]) for k, c in zip(i.tolist(), kind.tolist(), strict=True)], self.n[i], self.n[i])


class Corners:
    """Boxes of count vectors, each at its own resolution: upper corners, least and most sizes."""

    def __init__(self, kind: np.ndarray, tops: list[np.ndarray], least: np.ndarray, most: np.ndarray):
        self.kind, self.least, self.most = kind, least, most
        #: level -> (row of each box in the matrix, matrix of the boxes at least as fine, folded to the level)
        self.at: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for level in range(int(kind.max()) + 1 if len(kind) else 1):
            here = np.flatnonzero(kind >= level)
            row = np.zeros(len(kind), np.int64)
            row[here] = np.arange(len(here))
            flat = [tops[i].reshape(-1, RESOLUTION[level]).sum(0) for i in here.tolist()]
            self.at[level] = row, np.array(flat, np.int32).reshape(len(here), RESOLUTION[level])

    @property
    def coarse(self) -> np.ndarray:
        return self.at[0][1]

    def fits(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Whether the boxes i and j can hold a pair of the needed similarity, at the finest resolution they share."""
        ok = np.zeros(len(i), bool)
        level = np.minimum(self.kind[i], self.kind[j])
        for m in np.unique(level).tolist():
            row, top = self.at[m]
            which = np.flatnonzero(level == m)
            step = max(1, (1 << 22) // RESOLUTION[m])
            for k in range(0, len(which), step):
                w = which[k : k + step]
                a, b = i[w], j[w]
                ok[w] = may(top[row[a]], self.least[a], self.most[a], top[row[b]], self.least[b], self.most[b])
        return ok


def may(ca, la, ha, cb, lb, hb) -> np.ndarray:
    """Whether boxes (upper corner, least and most size) can hold a pair of the needed similarity."""
    fits = (100 * ha >= SHARE * lb) & (100 * hb >= SHARE * la)
    return fits & ((100 + SHARE) * np.minimum(ca, cb).sum(-1, dtype=np.int64) >= SHARE * (la + lb))


class CountTree:
    """R-tree over boxes of count vectors, packed by size and then by the widest coordinates, for a self join by overlap."""

    def __init__(self, points: np.ndarray, least: np.ndarray, most: np.ndarray | None = None):
        self.points, self.least, self.most = points, least, least if most is None else most
        order = np.lexsort((points.argmax(1), least))
        if len(order) > LEAF:
            wide = np.argsort(-points.var(0))[:2]
            slab = max(LEAF * FANOUT, int(len(order) ** 0.5) * LEAF)
            order = np.concatenate([part[np.lexsort((points[part, wide[1]], points[part, wide[0]]))] for part in np.split(order, range(slab, len(order), slab))])
        self.order = order
        #: leaves first; each level holds (upper corners, least sizes, most sizes)
        self.levels = []
        top, lo, hi, width = points[order], self.least[order], self.most[order], LEAF
        while True:
            at = np.arange(0, len(top), width)
            top, lo, hi = np.maximum.reduceat(top, at), np.minimum.reduceat(lo, at), np.maximum.reduceat(hi, at)
            self.levels.append((top, lo, hi))
            if len(top) == 1:
                return
            width = FANOUT

    def pairs(self) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Chunks (i, j) of boxes whose counts allow the similarity; every such pair once."""
        stack = [(len(self.levels) - 1, np.zeros(1, np.int64), np.zeros(1, np.int64))]
        while stack:
            level, a, b = stack.pop()
            if len(a) > 4096:
                stack += [(level, a[k : k + 4096], b[k : k + 4096]) for k in range(0, len(a), 4096)]
                continue
            if level < 0:
                i, j = self.order[a], self.order[b]
                ok = may(self.points[i], self.least[i], self.most[i], self.points[j], self.least[j], self.most[j])
                yield i[ok], j[ok]
                continue
            top, lo, hi = self.levels[level]
            ok = may(top[a], lo[a], hi[a], top[b], lo[b], hi[b])
            a, b = a[ok], b[ok]
            if not len(a):
                continue
            below = len(self.order) if level == 0 else len(self.levels[level - 1][0])
            width = LEAF if level == 0 else FANOUT
            x = (a[:, None] * width + np.arange(width))[:, :, None] + np.zeros((1, 1, width), np.int64)
            y = (b[:, None] * width + np.arange(width))[:, None, :] + np.zeros((1, width, 1), np.int64)
            x, y = x.ravel(), y.ravel()
            ok = (x < below) & (y < below) & ((x <= y) if level else (x < y))
            stack.append((level - 1, x[ok], y[ok]))


def _root(parent: np.ndarray, i: int) -> int:
    while parent[i] != i:
        parent[i] = parent[parent[i]]
        i = parent[i]
    return i


def _merge(parent: np.ndarray, i: np.ndarray, j: np.ndarray) -> None:
    """Joins the trees of each pair; the smaller index stays root."""
    for a, b in zip(i.tolist(), j.tolist(), strict=True):
        a, b = _root(parent, a), _root(parent, b)
        if a != b:
            parent[max(a, b)] = min(a, b)


def boxes(asked: DataFrame, exchange: Exchange, held, ranges: int) -> DataFrame:
    """Per range of tokens the boxes of a block (range -1: links inside the block, as document ids)."""
    names = ["range", "tokens", "owner", "id", "least", "most", "top"]

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for t, keys in zip(texts(b), b.column("held").to_pylist(), strict=True):
                x = Sets(t, *held.value)
                ok = exchange.among(mix(x.tokens), keys)
                token, owner = x.tokens[ok], x.owner[ok]
                if not len(token):
                    continue
                own, owner = np.unique(owner, return_inverse=True)
                own_ids, n, point = x.ids[own], x.n[own], x.points(own)
                # Neighbours in a token's list, by size, merge where they may be similar: this only makes boxes larger.
                order = np.lexsort((n[owner], token))
                token, owner = token[order], owner[order]
                same = np.flatnonzero(token[1:] == token[:-1])
                i, j = np.unique(np.stack([owner[same], owner[same + 1]]), axis=1) if len(same) else (same, same)
                fit = point.fits(i, j)
                parent = np.arange(len(own))
                _merge(parent, i[fit], j[fit])
                box = np.array([_root(parent, k) for k in range(len(own))])
                lead, box = np.unique(box, return_inverse=True)
                ids, least, most, kind = np.full(len(lead), LAST), np.full(len(lead), LAST), np.zeros(len(lead), np.int64), np.full(len(lead), len(SIZES))
                np.minimum.at(ids, box, own_ids)
                np.minimum.at(least, box, n)
                np.maximum.at(most, box, n)
                np.minimum.at(kind, box, point.kind)
                tops: list = [None] * len(lead)
                for k, q in enumerate(box.tolist()):
                    row, top = point.at[int(kind[q])]
                    tops[q] = top[row[k]] if tops[q] is None else np.maximum(tops[q], top[row[k]])
                rows = []
                if (inner := own_ids != ids[box]).any():
                    rows.append((-1, squash(ids[box][inner]), squash(own_ids[inner]), b"", b"", b"", b""))
                token, owner = np.unique(np.stack([token, box[owner].astype(U)]), axis=1)
                to = (mix(token) % U(ranges)).astype(np.int64)
                order = np.argsort(to, kind="stable")
                token, owner, to = token[order], owner[order].astype(np.int64), to[order]
                edge = [*runs(to).tolist(), len(to)]
                for a, z in zip(edge, edge[1:], strict=False):
                    used, local = np.unique(owner[a:z], return_inverse=True)
                    rows.append((int(to[a]), squeeze(token[a:z]), squash(local.astype(np.uint32)), squash(ids[used]), squash(least[used]), squash(most[used]), squash(np.concatenate([tops[k] for k in used]).astype(np.uint32))))
                yield table_of(rows, names)

    return asked.mapInArrow(emit, "range long, tokens binary, owner binary, id binary, least binary, most binary, top binary")


def _meet(t: pa.Table) -> pa.Table:
    """Links a, b between boxes that share a token and may hold a similar pair."""
    get = lambda c, kind: [unsquash(v, kind) for v in t.column(c).to_pylist()]
    token = [unsqueeze(v) for v in t.column("tokens").to_pylist()]
    ids = get("id", np.int64)
    base = np.cumsum([0, *[len(v) for v in ids]])
    owner = np.concatenate([o.astype(np.int64) + at for o, at in zip(get("owner", np.uint32), base, strict=False)])
    token, ids = np.concatenate(token), np.concatenate(ids)
    least, most = np.concatenate(get("least", np.int64)), np.concatenate(get("most", np.int64))
    kind = np.searchsorted(SIZES, least, "right")
    flat = np.concatenate(get("top", np.uint32)).astype(np.int64)
    box = Corners(kind, np.split(flat, np.cumsum(np.array(RESOLUTION)[kind])[:-1]), least, most)
    order = np.lexsort((owner, token))
    token, owner = token[order], owner[order]
    at = runs(token)
    count = np.diff(np.append(at, len(token)))
    small = np.repeat(count <= FEW, count)
    i = j = np.zeros(0, np.int64)
    for d in range(1, FEW):
        hit = np.flatnonzero((token[d:] == token[:-d]) & small[d:])
        i, j = np.unique(np.stack([np.append(i, owner[hit]), np.append(j, owner[hit + d])]), axis=1)
    parent = np.arange(len(ids))
    for a in range(0, len(i), 65536):
        p, q = i[a : a + 65536], j[a : a + 65536]
        ok = box.fits(p, q)
        _merge(parent, p[ok], q[ok])
    done = set()
    for a, n in zip(at[count > FEW].tolist(), count[count > FEW].tolist(), strict=True):
        who = owner[a : a + n]
        if (key := who.tobytes()) in done:
            continue
        done.add(key)
        root = np.array([_root(parent, k) for k in who])
        for p, q in CountTree(box.coarse[who], least[who], most[who]).pairs():
            fresh = root[p] != root[q]
            fresh[fresh] = box.fits(who[p[fresh]], who[q[fresh]])
            p, q = np.unique(np.sort(np.stack([root[p[fresh]], root[q[fresh]]]), axis=0), axis=1)
            _merge(parent, p, q)
            root = np.array([_root(parent, k) for k in root])
    root = np.array([_root(parent, k) for k in range(len(ids))], np.int64)
    apart = root != np.arange(len(ids))
    return pa.table({"a": ids[root[apart]], "b": ids[apart]})


def neighbours(asked: DataFrame, exchange: Exchange, held, ranges: int) -> DataFrame:
    """Links a, b between documents that share a prefix token and may be similar."""

    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            a, z = ([unsquash(v, np.int64) for v in b.column(c).to_pylist()] for c in ("tokens", "owner"))
            none = np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([*a, none])), pa.array(np.concatenate([*z, none]))], ["a", "b"])

    sent = cut(boxes(asked, exchange, held, ranges))
    inner = sent.where("range < 0").select("tokens", "owner").mapInArrow(local, "a long, b long")
    return inner.unionAll(sent.where("range >= 0").groupBy("range").applyInArrow(_meet, "a long, b long"))


def linked(sets: list[np.ndarray], side: np.ndarray | None = None) -> np.ndarray:
    """A label per set: equal where chains of links join them. With ``side``, only pairs across the sides are compared."""
    sizes = np.array([len(s) for s in sets], np.int64)
    label = np.arange(len(sets))
    ids, flat = np.unique(np.concatenate(sets), return_inverse=True)
    start = np.concatenate([[0], np.cumsum(sizes)])
    points = np.zeros((len(sets), GROUPS), np.int32)
    np.add.at(points, (np.repeat(np.arange(len(sets)), sizes), (np.concatenate(sets) % U(GROUPS)).astype(np.int64)), 1)
    flag = np.zeros(len(ids), bool)
    for i, j in CountTree(points, sizes).pairs():
        if side is not None:
            ok = side[i] != side[j]
            i, j = i[ok], j[ok]
        open_ = label[i] != label[j]
        i, j = i[open_], j[open_]
        order = np.argsort(i, kind="stable")
        i, j = i[order], j[order]
        for part in np.split(np.arange(len(i)), np.flatnonzero(np.diff(i)) + 1) if len(i) else []:
            a, others = i[part[0]], j[part]
            others = others[label[others] != label[a]]
            if not len(others):
                continue
            own = flat[start[a] : start[a + 1]]
            flag[own] = True
            n = sizes[others]
            ends = np.cumsum(n)
            at = np.arange(ends[-1]) + np.repeat(start[others] - (ends - n), n)
            both = np.add.reduceat(flag[flat[at]], ends - n, dtype=np.int64)
            flag[own] = False
            for o in others[100 * both >= SHARE * (sizes[a] + n - both)]:
                if label[o] != label[a]:
                    label[label == label[o]] = label[a]
    return label


def _verified(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Batches sorted by unit; gives links a, b of each unit: its documents to the first of their label."""
    held: list[pa.RecordBatch] = []
    key = None

    def done() -> pa.RecordBatch:
        t = pa.Table.from_batches(held)
        sets = shingle_sets(t.column("text").combine_chunks() if t.num_rows else pa.array([], pa.string()), WORDS)
        ids, side = t.column("doc_id").to_numpy(), t.column("side").to_numpy()
        label = linked(sets, side if t.column("two")[0].as_py() else None)
        order = np.lexsort((ids, label))
        ids, label = ids[order], label[order]
        first = np.ones(len(ids), bool)
        first[1:] = label[1:] != label[:-1]
        lead = ids[np.flatnonzero(first)][np.cumsum(first) - 1]
        return pa.RecordBatch.from_arrays([pa.array(lead[~first]), pa.array(ids[~first])], ["a", "b"])

    for b in batches:
        units = b.column("unit").to_numpy(zero_copy_only=False)
        cuts = [0, *(np.flatnonzero(units[1:] != units[:-1]) + 1).tolist(), len(units)]
        for a, z in zip(cuts, cuts[1:], strict=False):
            if z > a:
                if units[a] != key and held:
                    yield done()
                    held = []
                key = units[a]
                held.append(b.slice(a, z - a))
    if held:
        yield done()


def join(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id for every row of ``docs``."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    ship(docs.sparkSession)
    n_docs = docs.count()
    packed = cut(pack(docs))
    exchange = Exchange(packed.agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0])
    held = docs.sparkSession.sparkContext.broadcast(frequent(docs, n_docs))  # bounded by SAMPLE_DOCS documents
    each = cut(packed.mapInArrow(_sizes, "block long, doc_id long, n long, k1 long, k2 long"))
    known = each.where("n > 0 and doc_id is not null")
    # Keys of repeated sets, written first: in a join of two written tables Spark can split a group of many copies.
    rep = cut(known.groupBy("n", "k1", "k2").agg(F.min("doc_id").alias("rep"), F.count("*").alias("many")).where("many > 1").drop("many"))
    copies = cut(known.join(rep, ["n", "k1", "k2"]).where("doc_id <> rep").select("doc_id", "rep").distinct())
    shared = exchange.shared(packed, lambda t: (lambda x: (mix(x.tokens), x.owner))(Sets(t, *held.value)))
    link = neighbours(packed.join(shared, "block"), exchange, held, max(8, n_docs // DOCS_PER_RANGE)).distinct()
    for c in ("a", "b"):
        link = link.join(copies.select(F.col("doc_id").alias(c), F.col("rep").alias("r")), c, "left").withColumn(c, F.coalesce("r", c)).drop("r")
    near = cut(components(link))
    near = each.select("block", F.col("doc_id").alias("id"), "n").join(near, "id")
    size = near.groupBy("root").agg(F.ceil(F.greatest(F.count("*") / TILE, F.sum("n") / TILE_TOKENS)).alias("tiles"))
    dealt = near.join(size, "root").withColumn("tile", F.pmod(F.xxhash64("id"), F.col("tiles")))
    # Only the neighbourhoods' texts leave their blocks.
    asked = dealt.groupBy("block").agg(F.collect_list(F.struct("id", "root", "tile", "tiles")).alias("ask"))
    rows = packed.join(asked, "block").mapInArrow(_unpack, "unit string, doc_id long, side long, two boolean, text string")
    found = cut(rows.repartition("unit").sortWithinPartitions("unit").mapInArrow(_verified, "a long, b long"))
    root = components(found.unionAll(copies.select(F.col("rep").alias("a"), F.col("doc_id").alias("b"))))
    return each.join(root, each.doc_id == root.id, "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("root", "doc_id").alias("component_id"))


def _sizes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Every text's set size and 128-bit key."""
    none = np.zeros(0, U)
    for b in batches:
        for t in texts(b):
            x = Sets(t, none, none)
            ids = pa.array([None if i == LAST else int(i) for i in x.ids], pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x.n), t.block)), ids, pa.array(x.n), pa.array(x.k1.view(np.int64)), pa.array(x.k2.view(np.int64))], ["block", "doc_id", "n", "k1", "k2"])


def _unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The asked texts of a block, once for every unit (pair of tiles) of their neighbourhood, about SENT_BYTES at a time."""
    kinds = (pa.string(), pa.int64(), pa.int64(), pa.bool_(), pa.string())
    batch = lambda rows: pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], kinds[c]) for c in range(5)], ["unit", "doc_id", "side", "two", "text"])
    for b in batches:
        for t, ask in zip(texts(b), b.column("ask").to_pylist(), strict=True):
            at = {}
            for i, d in enumerate(t.ids.tolist()):
                at.setdefault(d, []).append(i)
            rows, size = [], 0
            for q in ask:
                for i in at.pop(q["id"], ()):  # repeated rows of an id are asked for once each
                    text = t.data[t.ends[i] : t.ends[i + 1]].tobytes().decode("utf-8", "replace")
                    for k in range(q["tiles"]):
                        lo, hi = min(k, q["tile"]), max(k, q["tile"])
                        rows.append((f"{q['root']}:{lo}:{hi}", q["id"], q["tile"], lo != hi, text))
                        size += len(text)
                        if size > SENT_BYTES:
                            yield batch(rows)
                            rows, size = [], 0
            if rows:
                yield batch(rows)


def op4_count_vector_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join(table(spark, sf_dir, "documents"))


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows whose id is the smallest of their component, columns unchanged; rows without doc_id stay."""
    gone = join(docs).where("component_id <> doc_id").select("doc_id").distinct()
    return docs.join(bounded(gone), "doc_id", "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])


ORACLE = r"""
with recursive t as (select row_number() over () as rid, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w from documents),
s as (select distinct rid, doc_id, array_to_string(w[i + 1:i + 5], ' ') as g from (select rid, doc_id, w, unnest(range(greatest(len(w) - 4, least(len(w), 1)))) as i from t)),
n as (select rid, count(*) as n from s group by rid),
p as (select a.rid as x, b.rid as y, any_value(a.doc_id) as dx, any_value(b.doc_id) as dy, count(*) as c from s a join s b on a.g = b.g and a.rid < b.rid group by 1, 2),
link as (select dx, dy from p join n a on x = a.rid join n b on y = b.rid where dx is not null and dy is not null and dx <> dy and 100 * c >= 80 * (a.n + b.n - c)),
two as (select dx as a, dy as b from link union select dy, dx from link),
reach as (select distinct a as id, a as to_id from two union select r.id, two.b from reach r join two on r.to_id = two.a),
root as (select id, min(to_id) as root from reach group by id)
select t.doc_id, coalesce(n.n, 0) as n_shingles, coalesce(root, t.doc_id) as component_id from t left join n on t.rid = n.rid left join root on t.doc_id = root.id
"""
