"""Language-model scoring by a weighted backoff automaton.

States are contexts of up to order - 1 words. A context has an arc for each word seen after it, with
the word's smoothed probability, and a failure arc to its shorter context, with the weight that
smoothing leaves to it: c / (c + m) goes to what was seen and m / (c + m) to the shorter context,
where c counts the context and m = concentration * c ** growth. The shortest context has an arc for
each known word, discounted by an estimate from the words seen once and twice; what the discounts
leave is the probability of an unknown word. One pass from left to right follows arcs and failures and
adds up logarithms.

Counts come from every training document, without cut-off. Texts are hashed into blocks. Each block
sends its distinct n-grams, with their counts in its training documents, to the shards of the key
space; a shard adds them up and answers each block with the totals of what it has asked for. Only
cells that hold n-grams are sent, so that their number is bounded by the n-grams of the blocks and not
by blocks times shards. Four totals over all words go to every block. So each task holds its own
block's part of the automaton and no table of all words is ever in one place; while it keys its texts
it holds the hashes of one order at a time. Keys of n-grams of two
words and more have as many bits as the input needs (`key_bits`), so that messages stay small.

Defined cases: null or empty text is its end token; a word unseen in training counts 0 and is scored
as unknown; without training documents all words are unknown and weigh as one class; repeated rows are
scored (and counted) one by one; an empty table gives an empty result.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusql.llm.common import fold
from corpusql.llm.wordhash import BEGIN, END, U, chain, pack_sorted, planes, unpack_sorted, unplanes, word_hashes

SENT = "shard int, block int, sent_keys binary, sent_counts binary"
ANSWER = "block int, shard int, totals binary"
STATS = ["tokens", "types", "once", "twice"]
#: In place of a shard's number: the row that brings a block the totals over all words.
OVERALL = -1
SCORED = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


@dataclass(frozen=True)
class LmParams:
    order: int = 2  # the query runs 3
    concentration: float = 2.0
    growth: float = 0.9
    folds: int = 5
    held_out: int = 1
    block_bytes: int = 10 << 20


def _grams(hashes: np.ndarray, sizes: np.ndarray, order: int):
    """For one order after the other the hashes of the n-grams that end at each token, and which tokens have one.

    Tokens are the words and one end. Near a text's begin, shorter n-grams begin with a mark, and
    orders beyond it have none.
    """
    lengths = sizes + 1
    stops = np.cumsum(lengths)
    tokens = np.full(int(stops[-1]) if len(sizes) else 0, END, dtype=U)
    inner = np.ones(len(tokens), dtype=bool)
    inner[stops - 1] = False
    tokens[inner] = hashes
    first = stops - lengths
    del hashes, inner
    yield tokens, np.ones(len(tokens), dtype=bool)
    if order == 1:
        return
    before = np.roll(tokens, 1)
    before[first] = BEGIN
    context = before  # the k words before each token, hashed
    ok = np.ones(len(tokens), dtype=bool)
    for k in range(2, order + 1):
        if k > 2:
            # One word further back: the context of the token before, followed by the word before.
            context = chain(np.roll(context, 1), before)
            ok = ok.copy()
            ok[first[lengths > k - 3] + k - 3] = False
        yield np.where(ok, chain(context, tokens), U(0)), ok  # without the zero the keys would follow the texts' order


def _distinct(keys: np.ndarray):
    """Rising distinct keys, and the place of each key among them."""
    order = np.argsort(keys)
    rising = keys[order]
    fresh = np.ones(len(keys), dtype=bool)
    np.not_equal(rising[1:], rising[:-1], out=fresh[1:])
    u = rising[fresh]
    del rising
    at = np.cumsum(fresh, dtype=np.int32)
    at -= 1
    inv = np.empty(len(keys), dtype=np.int32)
    inv[order] = at
    return u, inv


def key_bits(size: int, spare: int = 20) -> int:
    """Bits of the keys of n-grams of two words and more, for texts of so many bytes.

    A key meets another n-gram's by chance with a probability of at most 2 ** -spare, up to 64 bits.
    """
    return min(64, spare + max(size, 1).bit_length())


def _cells(keys: np.ndarray, n: int, bits: int = 64):
    """(shard, from, to) of each piece of a rising key array that one of n equal ranges of the key space holds."""
    if not len(keys):
        return []
    shard = np.minimum(keys // U((1 << bits) // n), U(n - 1)) if n > 1 else np.zeros(len(keys), dtype=U)
    start = np.flatnonzero(np.r_[True, shard[1:] != shard[:-1]])
    return zip(shard[start].tolist(), start.tolist(), [*start[1:].tolist(), len(keys)])


def _levels(texts, params: LmParams, bits: int):
    """For one order after the other: rising distinct keys, each token's place among them, which tokens count.

    First come the texts' numbers of tokens. Only one order's hashes are held at a time.
    """
    hashes, sizes = word_hashes(texts)
    yield sizes + 1
    grams = _grams(hashes, sizes, params.order)
    del hashes
    for k in range(params.order):
        level, ok = next(grams)
        if k:
            level >>= U(64 - bits)
        u, inv = _distinct(level)
        del level
        yield u, inv, ok


def _block_keys(texts, params: LmParams, bits: int = 64):
    levels = _levels(texts, params, bits)
    lengths, masks, uniques = next(levels), [], []
    for u, inv, ok in levels:
        masks.append(ok)
        uniques.append((u, inv))
    return masks, lengths, uniques


def _walk(texts, totals, stats, params: LmParams, bits: int):
    """Tokens, known tokens, base score and score of each text; totals(k) are those of the block's k-th keys."""
    levels = _levels(texts, params, bits)
    lengths = next(levels)
    begin = np.cumsum(lengths) - lengths
    _, inv, _ = next(levels)
    seen = totals(0).astype(np.float64)[inv]
    known = np.add.reduceat((seen > 0).astype(np.int64), begin)
    base = np.add.reduceat(np.log10((seen + 0.5) / (stats[0] + 0.5 * (stats[1] + 1))), begin)
    p = word_probability(seen, *stats)
    starts = seen[lengths[0] - 1]  # texts begin as often as they end
    # Arcs and failures, shortest context first: p is the weight of reaching the token from there.
    for k in range(1, params.order):
        c = np.roll(seen, 1)  # the context is the n-gram that ends at the token before
        if k == 1:
            c[begin] = starts
        del inv, seen
        _, inv, ok = next(levels)
        seen = totals(k).astype(np.float64)[inv]
        m = np.maximum(c, 1.0)
        m **= params.growth
        m *= params.concentration
        step = m * p
        step += seen
        m += c
        step /= m
        np.copyto(p, step, where=ok & (c > 0))
        del m, step, c
    return lengths, known, base, np.add.reduceat(np.log10(p, out=p), begin)


def score(docs: DataFrame, params: LmParams = LmParams()) -> DataFrame:
    """One row per row of docs; see SCORED."""
    spark = docs.sparkSession
    total = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n_blocks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), math.ceil(total / params.block_bytes))
    n_shards, bits = n_blocks, key_bits(total)
    held = fold(F.col("doc_id"), params.folds) == params.held_out
    src = docs.select(
        F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")).alias("text"), F.coalesce(held, F.lit(False)).alias("held_out"),
        F.pmod(F.xxhash64("doc_id", "text"), F.lit(n_blocks)).cast("int").alias("block"),
    )

    def send(group):
        import pyarrow as pa

        block = group.column("block")[0].as_py()
        train = ~np.asarray(group.column("held_out").to_pylist(), dtype=bool)
        masks, lengths, uniques = _block_keys(_texts(group), params, bits)
        counted = np.repeat(train, lengths)
        rows = {"shard": [], "block": [], "sent_keys": [], "sent_counts": []}
        for k, ((u, inv), ok) in enumerate(zip(uniques, masks)):
            n = np.bincount(inv[counted & ok], minlength=len(u)).astype(np.uint32)
            for s, a, b in _cells(u, n_shards, bits if k else 64):
                rows["shard"].append(k * n_shards + s)
                rows["block"].append(block)
                rows["sent_keys"].append(pack_sorted(u[a:b]))
                rows["sent_counts"].append(planes(n[a:b]))
        return pa.table(
            [pa.array(rows["shard"], pa.int32()), pa.array(rows["block"], pa.int32()), pa.array(rows["sent_keys"], pa.binary()),
             pa.array(rows["sent_counts"], pa.binary())],
            names=["shard", "block", "sent_keys", "sent_counts"],
        )

    def summed(group):
        """Number of keys of each block, the shard's totals, and where each of the blocks' keys is among them."""
        keys = [unpack_sorted(x.as_py()) for x in group.column("sent_keys")]
        sizes, keys = [len(x) for x in keys], np.concatenate(keys)
        u, inv = _distinct(keys)
        n, keys = len(u), None
        del u
        counts = np.concatenate([unplanes(x.as_py(), np.uint32) for x in group.column("sent_counts")])
        return sizes, np.bincount(inv, weights=counts, minlength=n).astype(np.int64), inv

    def add_up(group):
        import pyarrow as pa

        sizes, total, inv = summed(group)
        cut = np.cumsum([0, *sizes])
        answer = total[inv].astype(U)
        return pa.table(
            [group.column("block"), group.column("shard"), pa.array([planes(answer[a:b]) for a, b in zip(cut, cut[1:])], pa.binary())],
            names=["block", "shard", "totals"],
        )

    def overall(group):
        """A word shard's share of the totals over all words; nothing for longer n-grams."""
        import pyarrow as pa

        rows = []
        if group.column("shard")[0].as_py() < n_shards:
            total = summed(group)[1]
            rows = [[int(total.sum()), int((total > 0).sum()), int((total == 1).sum()), int((total == 2).sum())]]
        return pa.table([pa.array([r[i] for r in rows], pa.int64()) for i in range(4)], names=STATS)

    def traverse(group, answers):
        import pyarrow as pa

        if not group.num_rows:
            return pa.table([pa.array([], t) for t in _TYPES(pa)], names=_NAMES)
        shards = answers.column("shard").to_numpy()
        order = np.argsort(shards)
        shards, ranked = shards[order], answers.take(pa.array(order))
        stats = [ranked.column(c)[0].as_py() for c in STATS]  # OVERALL comes first

        def totals(k):
            a, b = np.searchsorted(shards, [k * n_shards, (k + 1) * n_shards])
            return np.concatenate([np.zeros(0, dtype=U), *[unplanes(x.as_py(), U) for x in ranked.column("totals").slice(a, b - a)]])

        lengths, known, base, logs = _walk(_texts(group), totals, stats, params, bits)
        held = group.column("held_out")
        return pa.table(
            [group.column("doc_id"), held, pa.array(lengths, pa.int64()), pa.array(known, pa.int64()),
             pa.array([stats[0]] * len(lengths), pa.int64()), pa.array(base, pa.float64()), pa.array(logs, pa.float64())],
            names=_NAMES,
        )

    sent = src.groupBy("block").applyInArrow(send, SENT)
    answers = sent.groupBy("shard").applyInArrow(add_up, ANSWER)
    sums = sent.groupBy("shard").applyInArrow(overall, ", ".join(f"{c} long" for c in STATS)).agg(
        *[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in STATS]
    )
    to_all = sums.select(F.explode(F.sequence(F.lit(0), F.lit(n_blocks - 1))).alias("block"), F.lit(OVERALL).alias("shard"), *STATS)
    answers = answers.unionByName(to_all, allowMissingColumns=True)
    return src.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(traverse, SCORED)


def _texts(group):
    """The texts of an Arrow table one by one, so that they are not held twice."""
    return (x.as_py() for x in group.column("text"))


_NAMES = [c.split()[0] for c in SCORED.split(", ")]


def _TYPES(pa):
    return [pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64()]


def word_probability(c, tokens: int, types: int, once: int, twice: int):
    """Probability of words by their counts without context; all unknown words share one event."""
    if tokens == 0:
        return np.full(len(c), 1.0)
    d = min(max(once / (once + 2 * twice), 0.1), 0.9) if once else 0.5
    return np.where(c > 0, (c - d) / tokens, d * types / tokens)
