"""MinHash near-dedup with sequential Bayesian verification.

1. Each text becomes the set of its distinct word shingles (64-bit hashes), its MinHash band keys and
   a signature of one byte per hash function. Equal sets are one class from here on.
2. Classes that share a band key are candidates. In a bucket each member is paired with the smallest
   one only: a star, linear in the bucket.
3. Candidate pairs compare their signatures batch by batch and stop once the posterior probability
   that their similarity reaches the threshold falls below the chosen miss probability. Survivors are
   confirmed on their full sets.
4. Links make components. A bucket of three or more that still holds several components may have links
   away from its smallest member: its members are compared across components, in chunks of bounded
   size, first by signatures, then, where any survive, by full sets.
5. Components over all links; the smallest doc_id of a component stays.

No pair is dropped: 32 bands of 4 miss a pair at a similarity of 0.8 with probability 5e-8.

Defined cases: null, empty or wordless texts have no shingles and are linked with nothing; fewer words
than a shingle are one shingle; rows that share a doc_id are told apart by their sets and end in the
component of that id; an empty table gives an empty result; other columns are ignored by `classify`
and kept by `deduplicate`.
"""

from __future__ import annotations


from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusql.llm.common import bounded, spare, stage
from corpusql.llm.wordhash import U, chain, mix, word_hashes


@dataclass(frozen=True)
class DedupParams:
    shingle: int = 5
    percent: int = 80  # link if 100 * intersection >= percent * union
    bands: int = 32
    rows: int = 4
    batch: int = 16
    miss: float = 1e-7
    chunk: int = 1024  # members of a bucket compared in one group
    seed: int = 7


def shingle_sets(texts, size: int) -> list[np.ndarray]:
    """Rising arrays of the distinct shingle hashes of each text."""
    hashes, sizes = word_hashes(texts)
    stops = np.cumsum(sizes)
    rolled = hashes
    for k in range(1, size):
        rolled = chain(rolled[: len(hashes) - k], hashes[k:]) if len(hashes) > k else rolled[:0]
    out = []
    for n, stop in zip(sizes.tolist(), stops.tolist()):
        if n == 0:
            out.append(hashes[:0])
        elif n < size:
            h = hashes[stop - n : stop - n + 1] + U(n)
            for k in range(1, n):
                h = chain(h, hashes[stop - n + k : stop - n + k + 1])
            out.append(mix(h))
        else:
            out.append(np.unique(rolled[stop - n : stop - size + 1]))
    return out


def signature(s: np.ndarray, mult: np.ndarray, add: np.ndarray) -> np.ndarray:
    """Least values of each hash function over a set, in pieces of bounded size."""
    low = np.full(len(mult), np.iinfo(np.uint32).max, dtype=np.uint32)
    for at in range(0, len(s), 2048):
        part = ((s[at : at + 2048, None] * mult + add) >> U(32)).astype(np.uint32)
        np.minimum(low, part.min(0), out=low)
    return low


def functions(params: DedupParams) -> tuple[np.ndarray, np.ndarray]:
    r = np.random.default_rng(params.seed)
    n = params.bands * params.rows
    return r.integers(1, 1 << 63, n, dtype=U) * U(2) + U(1), r.integers(0, 1 << 63, n, dtype=U)


def least_matches(params: DedupParams) -> list[int]:
    """After each batch, the fewest equal bytes at which a pair may still be similar enough.

    The posterior of the chance of equal bytes has a flat prior; the threshold's chance counts accidental
    equality of one-byte values.
    """
    n_all = params.bands * params.rows
    x = np.linspace(0, 1, 4001)[1:-1]
    t = params.percent / 100
    chance = t + (1 - t) / 256
    out = []
    for n in range(params.batch, n_all + 1, params.batch):
        for m in range(n + 1):
            logs = m * np.log(x) + (n - m) * np.log1p(-x)
            w = np.exp(logs - logs.max())
            if w[x >= chance].sum() / w.sum() >= params.miss:
                out.append(m)
                break
    return out


def surviving(a: np.ndarray, b: np.ndarray, bounds: list[int], batch: int) -> np.ndarray:
    """Indexes of the rows of byte matrices a and b that pass every batch's bound."""
    alive = np.arange(len(a))
    equal = np.zeros(len(a), dtype=np.int64)
    for i, least in enumerate(bounds):
        cols = slice(i * batch, (i + 1) * batch)
        equal = equal + (a[alive, cols] == b[alive, cols]).sum(1)
        ok = equal >= least
        alive, equal = alive[ok], equal[ok]
        if not len(alive):
            break
    return alive


def similar(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    small, large = sorted((len(x), len(y)))
    if 100 * small < percent * large:
        return False
    both = len(np.intersect1d(x, y, assume_unique=True))
    return 100 * both >= percent * (small + large - both)


def fingerprints(docs: DataFrame, params: DedupParams) -> DataFrame:
    """doc_id, n_shingles, fp1, fp2 (128-bit digest of the set), keys (band keys), sig."""
    mult, add = functions(params)

    def run(batches):
        import pyarrow as pa
        import xxhash

        for b in batches:
            for at in range(0, b.num_rows, 1000):
                part = b.slice(at, 1000)
                n, one, two, keys, sigs = [], [], [], [], []
                for s in shingle_sets(part.column("text").to_pylist(), params.shingle):
                    d = xxhash.xxh3_128_digest(s.tobytes())
                    low = signature(s, mult, add)
                    band = low.reshape(params.bands, params.rows).astype(U)
                    key = np.arange(params.bands, dtype=U)
                    for r in range(params.rows):
                        key = chain(key, band[:, r])
                    n.append(len(s))
                    one.append(int.from_bytes(d[:8], "big", signed=True))
                    two.append(int.from_bytes(d[8:], "big", signed=True))
                    keys.append(key.view(np.int64) if len(s) else [])
                    sigs.append((low & np.uint32(255)).astype(np.uint8).tobytes())
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), pa.array(n, pa.int64()), pa.array(one, pa.int64()), pa.array(two, pa.int64()),
                     pa.array(keys, pa.list_(pa.int64())), pa.array(sigs, pa.binary())],
                    ["doc_id", "n_shingles", "fp1", "fp2", "keys", "sig"],
                )

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(
        run, "doc_id long, n_shingles long, fp1 long, fp2 long, keys array<long>, sig binary"
    )


def _matrix(column) -> np.ndarray:
    rows = column.to_pylist()
    return np.frombuffer(b"".join(rows), np.uint8).reshape(len(rows), -1)


def verify(pairs: DataFrame, sigs: DataFrame, sets: DataFrame, params: DedupParams) -> DataFrame:
    """The pairs (a, b) whose sets are similar enough: Bayesian pruning, then full sets."""
    bounds = least_matches(params)

    def prune(batches):
        for b in batches:
            if b.num_rows:
                keep = surviving(_matrix(b.column("sa")), _matrix(b.column("sb")), bounds, params.batch)
                b = b.take(__import__("pyarrow").array(keep))
            yield b.select(["a", "b"])

    def exact(batches):
        import pyarrow as pa

        for b in batches:
            xs, ys = b.column("sa"), b.column("sb")
            keep = [
                i for i in range(b.num_rows)
                if similar(np.frombuffer(xs[i].as_py(), U), np.frombuffer(ys[i].as_py(), U), params.percent)
            ]
            yield b.take(pa.array(keep, pa.int64())).select(["a", "b"])

    def both(p, side, value):
        return p.join(side.select(F.col("node").alias("a"), F.col(value).alias("sa")), "a").join(
            side.select(F.col("node").alias("b"), F.col(value).alias("sb")), "b"
        ).select("a", "b", "sa", "sb")

    live = both(pairs, sigs, "sig").mapInArrow(prune, "a long, b long")
    return both(live, sets, "set").mapInArrow(exact, "a long, b long")


def components(links: DataFrame) -> DataFrame:
    """node, label: the smallest node of each component of links (a, b), by rounds until nothing changes."""
    arcs = links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()
    arcs = stage(arcs, "arcs")
    labels = stage(arcs.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("label")), "labels")
    while True:
        near = arcs.join(labels.select(F.col("node").alias("b"), "label"), "b").groupBy(F.col("a").alias("node")).agg(
            F.min("label").alias("near")
        )
        new = labels.join(near, "node").select("node", F.col("label").alias("old"), F.least("label", "near").alias("label"))
        jump = labels.select(F.col("node").alias("label"), F.col("label").alias("beyond"))
        new = new.join(jump, "label", "left").select("node", "old", F.least("label", F.coalesce("beyond", "label")).alias("label"))
        new = stage(new, "labels")
        changed = new.where(F.col("label") < F.col("old")).limit(1).count()
        labels = new.select("node", "label")
        if not changed:
            return labels


def _shingle_table(docs: DataFrame, ids: DataFrame, params: DedupParams) -> DataFrame:
    """node, set of the documents in ids (node, fp1); read again from their texts."""

    def run(batches):
        import pyarrow as pa

        for b in batches:
            for at in range(0, b.num_rows, 500):
                part = b.slice(at, 500)
                sets = shingle_sets(part.column("text").to_pylist(), params.shingle)
                import xxhash

                fps = [int.from_bytes(xxhash.xxh3_128_digest(s.tobytes())[:8], "big", signed=True) for s in sets]
                keep = [i for i, f in enumerate(fps) if f == part.column("fp1")[i].as_py()]
                yield pa.RecordBatch.from_arrays(
                    [part.column("node").take(pa.array(keep, pa.int64())), pa.array([sets[i].tobytes() for i in keep], pa.binary())],
                    ["node", "set"],
                )

    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    hit = texts.join(bounded(ids.withColumnRenamed("doc_id", "_id")), F.col("doc_id") == F.col("_id"))
    return hit.select("node", "fp1", "text").mapInArrow(run, "node long, set binary")


def classify(docs: DataFrame, params: DedupParams = DedupParams()) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row per row of docs."""
    prints = stage(fingerprints(docs, params), "prints")
    # Classes of equal sets, numbered by their smallest document.
    full = prints.where(F.col("n_shingles") > 0)
    classes = full.groupBy("fp1", "fp2").agg(
        F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("rows"), F.min_by(F.struct("keys", "sig"), "doc_id").alias("x")
    )
    classes = stage(
        classes.where(F.col("least").isNotNull()).select(
            F.xxhash64("fp1", "fp2").alias("node"), "fp1", "fp2", "least", "rows", "x.keys", "x.sig"
        ),
        "classes",
    )
    members = classes.select("node", F.explode("keys").alias("key"))
    buckets = stage(
        members.groupBy("key").agg(F.min("node").alias("hub"), F.max("node").alias("far"), F.count(F.lit(1)).alias("size"))
        .where(F.col("hub") < F.col("far")).select("key", "hub", "size"),
        "buckets",
    )
    inside = stage(members.join(bounded(buckets, 1_000_000), "key").select("key", "node", "hub", "size"), "inside")
    stars = inside.where(F.col("node") != F.col("hub")).select(F.col("hub").alias("a"), F.col("node").alias("b")).distinct()
    nodes = stage(inside.select("node").distinct(), "nodes")
    mine = stage(classes.join(bounded(nodes), "node", "left_semi").select("node", "fp1", F.col("least").alias("doc_id"), "sig"), "mine")
    sets = stage(_shingle_table(docs, mine.select("node", "fp1", "doc_id"), params), "sets").dropDuplicates(["node"])
    links = stage(verify(stars, mine, sets, params), "links")
    labels = components(links)

    more = across(inside, labels, mine, sets, params)
    if more is not None:
        links = links.union(more)
        labels = components(links)
    # Back to documents; labels are hashes, so the smallest document of each component is looked up.
    own = classes.join(labels, "node", "left").select("fp1", "fp2", "least", "rows", F.coalesce("label", "node").alias("label"))
    own = stage(own, "own")
    smallest = stage(own.groupBy("label").agg(F.min("least").alias("component_id"), F.count(F.lit(1)).alias("n")), "smallest")
    linked = own.join(bounded(smallest.where("n > 1").drop("n")), "label", "left")
    begin = F.coalesce("component_id", "least")
    final = stage(linked.where((F.col("rows") > 1) | (begin < F.col("least"))).select("fp1", "fp2", begin.alias("component_id")), "components")
    # Classes of a single row that begin their component need no lookup: only the others are joined.
    out = prints.select("doc_id", "n_shingles", "fp1", "fp2").join(bounded(final), ["fp1", "fp2"], "left")
    cid = F.when(F.col("n_shingles") == 0, F.col("doc_id")).otherwise(F.coalesce("component_id", "doc_id"))
    return out.select("doc_id", "n_shingles", cid.alias("component_id"), F.coalesce(cid == F.col("doc_id"), F.lit(True)).alias("kept"))


def across(inside: DataFrame, labels: DataFrame, sigs: DataFrame, sets: DataFrame, params: DedupParams) -> DataFrame | None:
    """Links between members of one bucket that the stars left in different components; None if there can be none."""
    named = inside.where(F.col("size") > 2).join(bounded(labels), "node", "left").select(
        "key", "node", "hub", F.coalesce("label", "node").alias("label")
    )
    named = stage(named, "named")
    open_keys = named.groupBy("key").agg(
        F.min("label").alias("lo"), F.max("label").alias("hi"), F.count(F.lit(1)).alias("m"),
        F.sum(F.xxhash64("node").cast("decimal(20,0)")).cast("string").alias("same"),
    ).where(F.col("lo") < F.col("hi"))
    # Buckets of the same members are one piece of work.
    open_keys = stage(open_keys.groupBy("m", "same").agg(F.min("key").alias("key")), "open")
    if not open_keys.limit(1).count():
        return None
    todo = stage(named.join(bounded(open_keys.select("key", "m")), "key"), "todo")
    bounds = least_matches(params)

    def grid(frame):
        """Each member goes to the pairs of chunks that it belongs to: (chunk, chunk) once, others both ways."""
        k = F.ceil(F.col("m") / params.chunk).cast("int")
        c = F.pmod(F.xxhash64("node", "key"), k).cast("int")
        cells = F.transform(F.sequence(F.lit(0), k - 1), lambda d: F.struct(F.least(c, d).alias("i"), F.greatest(c, d).alias("j")))
        return frame.withColumn("own", c).withColumn("cell", F.explode(cells)).select("*", "cell.i", "cell.j").drop("cell", "m")

    def candidates(table):
        """Index pairs across components, and chunks if these differ, that survive pruning."""
        sig, label = _matrix(table.column("sig")), table.column("label").to_numpy()
        node, hub, own = (table.column(c).to_numpy() for c in ("node", "hub", "own"))
        i, j = table.column("i")[0].as_py(), table.column("j")[0].as_py()
        left = np.flatnonzero(own == i)
        right = np.flatnonzero(own == j)
        for x in left:
            ys = right[(label[right] != label[x]) & (node[right] != hub[x])]
            ys = ys[ys > x] if i == j else ys
            if node[x] == hub[x] or not len(ys):
                continue
            for y in ys[surviving(np.broadcast_to(sig[x], (len(ys), sig.shape[1])), sig[ys], bounds, params.batch)]:
                yield int(x), int(y)

    def find(table):
        import pyarrow as pa

        hit = sorted({k for pair in candidates(table) for k in pair})
        at = pa.array(hit, pa.int64())
        return table.select(["key", "node", "hub", "label", "own", "i", "j", "sig"]).take(at)

    def confirm(table):
        import pyarrow as pa

        node, label = table.column("node").to_numpy(), table.column("label").to_numpy()
        sets = [np.frombuffer(x.as_py(), U) for x in table.column("set")]
        parent = {int(x): int(x) for x in label}

        def root(x):
            while parent[x] != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        found = []
        for x, y in candidates(table):
            rx, ry = root(int(label[x])), root(int(label[y]))
            if rx != ry and similar(sets[x], sets[y], params.percent):
                parent[max(rx, ry)] = min(rx, ry)
                found.append((int(node[x]), int(node[y])))
        return pa.table([pa.array([f[0] for f in found], pa.int64()), pa.array([f[1] for f in found], pa.int64())], names=["a", "b"])

    cells = grid(todo).join(sigs.select("node", "sig"), "node")
    shape = "key long, node long, hub long, label long, own int, i int, j int, sig binary"
    live = cells.select("key", "node", "hub", "label", "own", "i", "j", "sig").groupBy("key", "i", "j").applyInArrow(find, shape)
    live = stage(live, "live")
    if not live.limit(1).count():
        return None
    full = live.join(sets, "node").select("key", "node", "hub", "label", "own", "i", "j", "sig", "set")
    return stage(full.groupBy("key", "i", "j").applyInArrow(confirm, "a long, b long"), "more")


def deduplicate(docs: DataFrame, params: DedupParams = DedupParams()) -> DataFrame:
    """docs without the rows that are not the smallest of their component; all columns stay."""
    name = spare(docs, "gone")
    gone = stage(classify(docs, params).where(~F.col("kept")).select(F.col("doc_id").alias(name)).distinct(), "duplicates")
    return docs.join(bounded(gone), F.col("doc_id") == F.col(name), "left_anti")
