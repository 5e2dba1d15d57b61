"""Operator 3: documents whose sets of word shingles overlap nearly whole.

Two sets link when 100 * common >= percent * all. Way through Spark:

1. Each text becomes its set of shingle fingerprints. Equal sets are one node
   from here on, so copies cost nothing more.
2. Sets that link share a token among their first few in any fixed order of all
   tokens. The order is by fingerprint, with tokens that are frequent among first
   tokens last; which tokens count as frequent changes only the work, never the
   result, so their number is bounded. Nodes that share a first token form a block;
   equal blocks are one.
3. Inside a block a signature tree is built: leaves hold a bitmap of a set's
   tokens and its size, inner nodes the OR of the bitmaps, the range of sizes and
   the most tokens that share a bit. Pairs of tree nodes are followed downwards
   from the root pair and left as soon as the most overlap that bitmaps and sizes
   allow is too small. Of the pairs left, a block sends on those of one spanning
   forest, fewer than it has members, and names the members that have such pairs.
4. The forest's pairs are verified on their sets; components of the links that
   hold are the first groups.
5. Blocks of more than ``STAR`` nodes had only pairs with their hub in that forest.
   Those that still hold several groups go down the tree too, in cells of bounded
   size, for pairs of different groups; steps 3 and 4 again.
6. Named members whose block still holds several groups travel with finer bitmaps,
   and those that have pairs even so with their sets, once for all blocks that
   connect them. The task verifies every pair of different groups that the tree
   leaves and joins groups as it goes, so it sends fewer links than it has members.

So no link between components is missed, rows sent grow with blocks' members, and
no task holds more than ``PART_BYTES`` of a block's cell twice.

Edge cases: a text of fewer words than a shingle is one shingle, the whole
sequence; null, empty or blank texts have the empty set and are alone; null doc_id
is kept and comes first; rows that repeat belong together; very long texts are
read whole, one at a time; an empty table gives no rows; further columns don't
matter. Shingles are compared by 64-bit fingerprints.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..runtime import discard, prepare, staged, table
from .common import NULL_ID, restored
from .components import components
from .textnum import LOWER, U, byte_sums, flatten, mix, runs_hash, slices, spans_hash, starts_within, words

#: From how many first places on a token goes late, and how many tokens may.
LATE, MOST_LATE = 24, 200_000
#: Blocks above this size try their hub before other pairs.
STAR = 48
FANOUT = 8
#: Nodes, and bytes of their sets, of a block's cell; larger blocks are dealt in cells.
PART, PART_BYTES = 1024, 4 << 20
#: Most bytes of postings that one task puts in order.
BUCKET_BYTES = 32 << 20
#: Bytes that one call of a Python worker gets, about.
DEAL_BYTES = 4 << 20
#: Bytes of text that are hashed at once.
SLICE = 512 << 10
#: Ids (8 bytes each) that a broadcast of candidate documents may hold.
BROADCAST_IDS = 2_000_000
#: Pairs that one unit verifies, about.
UNIT_PAIRS = 1024

_SKETCH = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("th", T.LongType()), T.StructField("n", T.LongType()), T.StructField("node", T.LongType()), T.StructField("first", T.ArrayType(T.LongType())), T.StructField("bits", T.BinaryType())])


def shingle_sets(b: np.ndarray, off: np.ndarray, size: int):
    """Sorted distinct shingle fingerprints of each text."""
    b = LOWER[b]
    s, e, doc = words(b, off)
    keys = spans_hash(byte_sums(b), s, e)
    n_docs = len(off) - 1
    hashes, ok = runs_hash(keys, size), starts_within(doc, size)
    hashes, owner = hashes[ok], doc[: len(ok)][ok]
    count = np.bincount(doc, minlength=n_docs)
    first = np.concatenate(([0], np.cumsum(count)))
    for k in np.flatnonzero((count > 0) & (count < size)).tolist():
        hashes = np.append(hashes, runs_hash(keys[first[k] : first[k + 1]], int(count[k])))
        owner = np.append(owner, k)
    order = np.lexsort((hashes, owner))
    hashes, owner = hashes[order], owner[order]
    new = np.ones(len(hashes), bool)
    new[1:] = (hashes[1:] != hashes[:-1]) | (owner[1:] != owner[:-1])
    hashes, owner = hashes[new], owner[new]
    at = np.searchsorted(owner, np.arange(n_docs + 1))
    return [hashes[at[k] : at[k + 1]] for k in range(n_docs)]


def node_of(tokens: np.ndarray) -> int:
    """A set's identity."""
    return int.from_bytes(hashlib.blake2b(tokens.tobytes(), digest_size=8).digest(), "little", signed=True)


def first_tokens(tokens: np.ndarray, percent: int, late: np.ndarray) -> np.ndarray:
    """As many tokens, first in the common order, as a linked set must share one of."""
    n = len(tokens) - -(-percent * len(tokens) // 100) + 1
    if not len(tokens):
        return tokens
    if len(late):
        at = np.minimum(np.searchsorted(late, tokens), len(late) - 1)
        is_late = late[at] == tokens
        if is_late[:n].any():
            tokens = np.concatenate((tokens[~is_late], tokens[is_late]))
    return tokens[:n]


def bitmap(tokens: np.ndarray, times: int = 1) -> bytes:
    """One bit for each token; places: ``times`` the tokens, up to twice that."""
    n = max(64, 1 << int(times * len(tokens) - 1).bit_length())
    bits = np.zeros(n, bool)
    bits[(tokens & U(n - 1)).astype(np.int64)] = True
    return np.packbits(bits, bitorder="little").tobytes()


def needed(n1: np.ndarray, n2: np.ndarray, percent: int) -> np.ndarray:
    """Least overlap of linked sets of these sizes."""
    return -(-percent * (n1 + n2) // (100 + percent))


class SignatureTree:
    """Sets of one block, in order of label and size, under nodes of ``FANOUT`` children."""

    def __init__(self, sizes: np.ndarray, maps: list[bytes], label: np.ndarray):
        width = min(map(len, maps))
        wide = [np.frombuffer(m, np.uint64) for m in maps]
        rows = np.stack([np.bitwise_or.reduce(w.reshape(-1, width // 8), axis=0) for w in wide])
        alone = len(np.unique(label)) == len(label)
        self.order = np.lexsort((rows[:, 0], sizes)) if alone else np.lexsort((sizes, label))
        rows, sizes, label = rows[self.order], sizes[self.order], label[self.order]
        slack = sizes - np.bitwise_count(rows).sum(axis=1, dtype=np.int64)
        self.levels = [(rows, sizes, sizes, slack, label, label)]
        while len(self.levels[-1][0]) > FANOUT:
            rows, low, high, slack, least, most = self.levels[-1]
            at = np.arange(0, len(rows), FANOUT)
            self.levels.append((np.bitwise_or.reduceat(rows, at, axis=0), np.minimum.reduceat(low, at), np.maximum.reduceat(high, at), np.maximum.reduceat(slack, at), np.minimum.reduceat(least, at), np.maximum.reduceat(most, at)))

    def pairs(self, percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Pairs of places (in the given order) of different labels whose bound
        reaches the threshold, and by how many tokens."""
        a, b = np.triu_indices(len(self.levels[-1][0]))
        for depth in range(len(self.levels) - 1, -1, -1):
            if not depth:
                a, b = a[a < b], b[a < b]
            a, b, over = self.kept(depth, a, b, percent)
            if depth:
                n = len(self.levels[depth - 1][0])
                child = np.arange(FANOUT)
                a = (a[:, None, None] * FANOUT + child[None, :, None] + 0 * child[None, None, :]).reshape(-1)
                b = (b[:, None, None] * FANOUT + child[None, None, :] + 0 * child[None, :, None]).reshape(-1)
                ok = (a <= b) & (b < n)
                a, b = a[ok], b[ok]
        return self.order[a], self.order[b], over

    def kept(self, depth: int, a: np.ndarray, b: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        rows, low, high, slack, first, last = self.levels[depth]
        least = needed(low[a], low[b], percent)
        ok = (np.minimum(high[a], high[b]) >= least) & ~((first[a] == last[a]) & (first[b] == last[b]) & (first[a] == first[b]))
        a, b, least = a[ok], b[ok], least[ok]
        over = [np.zeros(0, np.int64)]
        step = max(16, (2 << 20) // (8 * rows.shape[1]))
        for at in range(0, len(a), step):
            x, y = a[at : at + step], b[at : at + step]
            common = np.bitwise_count(rows[x] & rows[y]).sum(axis=1, dtype=np.int64)
            over.append(np.minimum(slack[x], slack[y]) + common - least[at : at + step])
        over = np.concatenate(over)
        keep = over >= 0
        return a[keep], b[keep], over[keep]


def tree_pairs(sizes: np.ndarray, maps: list[bytes], label: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """What :meth:`SignatureTree.pairs` gives, by a tree for each width of bitmaps.
    Sizes that link are less than twice apart, so beside a width only the next one
    matters, folded; else the shortest text's width would blur all others."""
    wide = np.array([len(m) for m in maps])
    found = []
    for w in np.unique(wide).tolist():
        own = wide == w
        some = np.flatnonzero(own | ((wide == 2 * w) & (sizes * percent <= 100 * sizes[own].max())))
        if len(some) > 1:
            a, b, over = SignatureTree(sizes[some], [maps[k] for k in some.tolist()], label[some]).pairs(percent)
            ok = own[some[a]] | own[some[b]]
            found.append((some[a[ok]], some[b[ok]], over[ok]))
    z = np.zeros(0, np.int64)
    return tuple(map(np.concatenate, zip(*found, strict=True))) if found else (z, z, z)


def hub_pairs(sizes: np.ndarray, maps: list[bytes], percent: int) -> tuple[np.ndarray, np.ndarray]:
    """The pairs with the first place whose bound reaches the threshold."""
    wide = np.array([len(m) for m in maps])
    found = [np.zeros(0, np.int64)]
    for w in (wide[0] // 2, wide[0], wide[0] * 2):
        some = np.append(0, 1 + np.flatnonzero(wide[1:] == w))
        if len(some) > 1:
            tree = SignatureTree(sizes[some], [maps[k] for k in some.tolist()], np.arange(len(some)))
            place = np.argsort(tree.order)
            found.append(some[tree.order[tree.kept(0, np.full(len(some) - 1, place[0]), place[1:], percent)[1]]])
    found = np.concatenate(found)
    return np.zeros(len(found), np.int64), found


class Groups:
    """Union-find over labels."""

    def __init__(self, label: np.ndarray):
        self.own, self.at = np.unique(label, return_inverse=True)
        self.parent = list(range(len(self.own)))
        self.left = len(self.own)

    def top(self, k: int) -> int:
        k = int(self.at[k])
        while self.parent[k] != k:
            self.parent[k] = self.parent[self.parent[k]]
            k = self.parent[k]
        return k

    def apart(self, a: int, b: int) -> bool:
        return self.top(a) != self.top(b)

    def join(self, a: int, b: int) -> None:
        self.parent[self.top(a)] = self.top(b)
        self.left -= 1


def forest(a: np.ndarray, b: np.ndarray, node: np.ndarray, label: np.ndarray, over: np.ndarray) -> np.ndarray:
    """Places of the pairs that span what all pairs connect. Of two labels' pairs
    only that with the most overlap to spare is tried, of single nodes those with
    the smallest node come first, so that blocks with the same nodes choose alike."""
    least, most = np.minimum(label[a], label[b]), np.maximum(label[a], label[b])
    order = np.lexsort((node[b], node[a], -over, most, least))
    new = np.ones(len(order), bool)
    new[1:] = (least[order[1:]] != least[order[:-1]]) | (most[order[1:]] != most[order[:-1]])
    groups, out = Groups(label), []
    for k in order[new].tolist():
        if groups.apart(a[k], b[k]):
            groups.join(a[k], b[k])
            out.append(k)
            if groups.left == 1:
                break
    return np.array(out, np.int64)


def similar(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    """Whether two sorted sets link."""
    if len(x) > len(y):
        x, y = y, x
    at = np.minimum(np.searchsorted(y, x), len(y) - 1)
    common = int((y[at] == x).sum())
    return 100 * common >= percent * (len(x) + len(y) - common)


def _tasks_of(group: pa.Table, key: str, *columns: str):
    """Each task's rows, a node once, as (key, node, arrays of the columns)."""
    where, node = group[key].to_numpy(), group["node"].to_numpy()
    order = np.lexsort((node, where))
    where, node = where[order], node[order]
    new = np.ones(len(node), bool)
    new[1:] = (where[1:] != where[:-1]) | (node[1:] != node[:-1])
    order, where, node = order[new], where[new], node[new]
    cut = np.flatnonzero(np.concatenate(([True], where[1:] != where[:-1], [True])))
    chosen = group.select(columns).combine_chunks()
    for lo, hi in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
        if hi - lo > 1:
            part = chosen.take(pa.array(order[lo:hi]))
            yield where[lo], node[lo:hi], *(part[c].to_pylist() if pa.types.is_binary(part.schema.field(c).type) else part[c].to_numpy() for c in columns)


def _sets(docs: DataFrame, size: int, percent: int, late: np.ndarray) -> DataFrame:
    """Sketches of doc_id, th (hash of the text) and text; columns after these
    three are carried along."""
    others = docs.columns[3:]
    packed = docs.sparkSession.sparkContext.broadcast(late.tobytes())

    def sketch(batches):
        own = np.frombuffer(packed.value, np.uint64)
        for batch in batches:
            b, off = flatten(batch.column(2))
            n, node, first, bits = [], [], [], []
            for lo, hi in slices(off, SLICE):
                for tokens in shingle_sets(b[off[lo] : off[hi]], off[lo : hi + 1] - off[lo], size):
                    n.append(len(tokens))
                    node.append(node_of(tokens) if len(tokens) else None)
                    first.append(first_tokens(tokens, percent, own).view(np.int64))
                    bits.append(bitmap(tokens) if len(tokens) else None)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n, pa.int64()), pa.array(node, pa.int64()), pa.array(first, pa.list_(pa.int64())), pa.array(bits, pa.binary()), *batch.columns[3:]], ["doc_id", "th", "n", "node", "first", "bits", *others])

    return docs.mapInArrow(sketch, T.StructType([*_SKETCH.fields, *docs.schema.fields[3:]]))


def _late_tokens(docs: DataFrame, size: int, percent: int) -> np.ndarray:
    """Tokens that stand first in many sets: a bounded list, the commonest."""
    none = np.zeros(0, np.uint64)

    def count(batches):
        for batch in batches:
            b, off = flatten(batch.column(0))
            for lo, hi in slices(off, SLICE):
                sets = shingle_sets(b[off[lo] : off[hi]], off[lo : hi + 1] - off[lo], size)
                values, n = np.unique(np.concatenate([first_tokens(x, percent, none) for x in sets]), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(values.view(np.int64)), pa.array(n.astype(np.int64))], ["token", "k"])

    counts = docs.select("text").mapInArrow(count, "token long, k long").groupBy("token").agg(F.sum("k").alias("k"))
    rows = counts.filter(F.col("k") >= LATE).orderBy(F.desc("k"), "token").limit(MOST_LATE).select("token").collect()
    return np.sort(np.array([r["token"] % 2**64 for r in rows], np.uint64))


def _packed_postings(nodes: DataFrame, buckets: int) -> DataFrame:
    """bucket, postings: for each batch of nodes and bucket of tokens, three rows of
    64-bit values (token, node, n). Packed, they take the same bytes at any number
    of partitions."""

    def pack(batches):
        for batch in batches:
            first = batch.column(2)
            tokens = first.flatten().to_numpy(zero_copy_only=False)
            sizes = np.diff(first.offsets.to_numpy())
            rows = np.stack((tokens, np.repeat(batch.column(0).to_numpy(), sizes), np.repeat(batch.column(1).to_numpy(), sizes)))
            bucket = (tokens.view(np.uint64) % U(buckets)).astype(np.int64)
            order = np.argsort(bucket, kind="stable")
            rows, bucket = rows[:, order], bucket[order]
            own, cut = np.unique(bucket, return_index=True)
            cut = np.append(cut, len(bucket)).tolist()
            for at in range(0, len(own), 4096):
                some = range(at, min(at + 4096, len(own)))
                yield pa.RecordBatch.from_arrays([pa.array(own[at : at + 4096]), pa.array([np.ascontiguousarray(rows[:, cut[k] : cut[k + 1]]).tobytes() for k in some], pa.binary())], ["bucket", "postings"])

    return nodes.select("node", "n", "first").mapInArrow(pack, "bucket long, postings binary")


def _unpacked(column) -> np.ndarray:
    return np.concatenate([np.frombuffer(x, np.int64).reshape(3, -1) for x in column.to_pylist()], axis=1)


def _blocks(nodes: DataFrame, percent: int) -> DataFrame:
    """block, node, k (members), least (smallest member) for nodes that share a
    first token; equal blocks once. A member is left out if its size is too far from
    all others' for a link. A bucket that holds more than BUCKET_BYTES, by a token
    that very many sets share, goes through aggregations and joins instead, which
    Spark splits."""
    total = nodes.select(F.sum(F.size("first")).cast("long")).first()[0] or 0
    buckets = max(int(nodes.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-24 * total // DEAL_BYTES))
    packed = _packed_postings(nodes, buckets)
    hot = [r["bucket"] for r in packed.groupBy("bucket").agg(F.sum(F.length("postings")).alias("size")).filter(F.col("size") > BUCKET_BYTES).select("bucket").collect()]

    def gather(group: pa.Table) -> pa.Table:
        token, node, n = _unpacked(group["postings"])
        order = np.lexsort((node, n, token))
        token, node, n = token[order], node[order], n[order]
        fits = (token[1:] == token[:-1]) & (100 * n[:-1] >= percent * n[1:])
        keep = np.append(fits, False) | np.insert(fits, 0, False) if len(token) else fits
        token, node = token[keep], node[keep]
        order = np.lexsort((node, token))
        token, node = token[order], node[order]
        head = np.flatnonzero(np.append(True, token[1:] != token[:-1])) if len(token) else np.zeros(0, np.int64)
        k = np.diff(np.append(head, len(token)))
        out: dict[str, list] = {c: [] for c in ("block", "part", "k", "h", "least", "most", "members")}
        if len(head):
            marks = np.add.reduceat(mix(node.view(np.uint64)), head).view(np.int64)
            least, most = node[head], node[head + k - 1]
            # tokens with the same nodes (by count, sum of hashes and ends) are one block
            once = np.unique(np.stack((k, marks, least, most)), axis=1, return_index=True)[1]
            for j in np.sort(once).tolist():
                for part, at in enumerate(range(int(head[j]), int(head[j] + k[j]), 4096)):
                    values = (token[head[j]], part, k[j], marks[j], least[j], most[j], node[at : min(at + 4096, int(head[j] + k[j]))])
                    for c, v in zip(out, values, strict=True):
                        out[c].append(v)
        kinds = dict.fromkeys(out, pa.int64()) | {"members": pa.list_(pa.int64())}
        return pa.table({c: pa.array(v, kinds[c]) for c, v in out.items()})

    some = packed.filter(~F.col("bucket").isin(hot)) if hot else packed
    rows = some.groupBy("bucket").applyInArrow(gather, "block long, part long, k long, h long, least long, most long, members array<long>")
    rows = staged(rows, "blocks")
    kept = rows.filter("part = 0").groupBy("k", "h", "least", "most").agg(F.min("block").alias("block")).select("block")
    found = rows.join(kept, "block", "left_semi").select("block", F.explode("members").alias("node"), "k", "least")
    if hot:
        found = found.unionByName(_hot_blocks(nodes.select("node", "n", F.explode("first").alias("token")).filter(F.pmod(F.col("token").cast("decimal(20,0)") + F.when(F.col("token") < 0, F.lit(2**64).cast("decimal(20,0)")).otherwise(0), F.lit(buckets).cast("decimal(20,0)")).cast("long").isin(hot))))
    return found


def _hot_blocks(postings: DataFrame) -> DataFrame:
    shared = postings.groupBy("token").agg(F.count("*").alias("k"), F.sum(F.xxhash64("node").cast("decimal(20,0)")).alias("h"), F.min("node").alias("least"), F.max("node").alias("most")).filter("k > 1")
    kept = shared.groupBy("k", "h", "least", "most").agg(F.min("token").alias("token"))
    return postings.join(kept.select("token", "k", "least"), "token").select(F.col("token").alias("block"), "node", "k", "least")


def _deals(rows: DataFrame, size) -> int:
    """Into how many calls of a Python worker so many bytes are dealt."""
    total = rows.select(F.sum(size)).first()[0] or 0
    return max(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-int(total) // DEAL_BYTES))


def _candidates(members: DataFrame, percent: int, deals: int) -> DataFrame:
    """task, a, b: the pairs of each task's forest; and, with a = b, its members
    that stand in further pairs. Columns of members: task, node, n, bits, label,
    star (whether only pairs with the smallest node are wanted)."""

    def work(group: pa.Table) -> pa.Table:
        tasks, left, right = [], [], []
        for task, node, n, maps, label, star in _tasks_of(group, "task", "n", "bits", "label", "star"):
            if (label == label[0]).all():
                continue
            if star[0]:
                x, y = hub_pairs(n, maps, percent)
            else:
                x, y, over = tree_pairs(n, maps, label, percent)
                chosen = forest(x, y, node, label, over)
                if len(chosen) < len(x):
                    named = node[np.unique(np.concatenate((x, y)))]
                    tasks.append(np.full(len(named), task))
                    left.append(named)
                    right.append(named)
                x, y = x[chosen], y[chosen]
            tasks.append(np.full(len(x), task))
            left.append(np.minimum(node[x], node[y]))
            right.append(np.maximum(node[x], node[y]))
        return pa.table({"task": _flat(tasks), "a": _flat(left), "b": _flat(right)})

    return members.withColumn("deal", F.pmod(F.xxhash64("task"), F.lit(deals))).groupBy("deal").applyInArrow(work, "task long, a long, b long")


def _flat(parts: list[np.ndarray]) -> np.ndarray:
    return np.concatenate(parts) if parts else np.zeros(0, np.int64)


def _with_text(docs: DataFrame, nodes: DataFrame, wanted: DataFrame, values: int) -> DataFrame:
    """text and columns of wanted for each wanted node; ``values`` numbers a row of
    wanted has, about. A node's text is found by doc_id and hash of the text, so
    rows that share a doc_id don't multiply."""
    wanted = wanted.join(nodes.select("node", "doc_id", "th"), "node")
    small = wanted.count() * values <= BROADCAST_IDS
    return docs.join(F.broadcast(wanted) if small else wanted, ["doc_id", "th"]).drop("doc_id", "th")


def _shipped(docs: DataFrame, nodes: DataFrame, wanted: DataFrame, values: int, size: int, exact: bool) -> DataFrame:
    """unit, node, label, tokens for each unit that wants a node's set, or (not
    exact) its size and fine bitmap. Columns of wanted: node, label, units."""
    some = _with_text(docs, nodes, wanted, values)

    def sets(batches):
        for batch in batches:
            b, off = flatten(batch.column(0))
            wanted_here, label, units = (batch.column(k).to_pylist() for k in (1, 2, 3))
            seen: set[int] = set()
            for lo, hi in slices(off, SLICE):
                node, own, tokens, unit = [], [], [], []
                for k, x in enumerate(shingle_sets(b[off[lo] : off[hi]], off[lo : hi + 1] - off[lo], size), lo):
                    if wanted_here[k] in seen or node_of(x) != wanted_here[k]:
                        continue
                    seen.add(wanted_here[k])
                    unit += units[k]
                    node += [wanted_here[k]] * len(units[k])
                    own += [label[k]] * len(units[k])
                    tokens += [x.tobytes() if exact else len(x).to_bytes(8, "little") + bitmap(x, 4)] * len(units[k])
                step = max(1, (4 << 20) // max(map(len, tokens), default=1))
                for at in range(0, len(unit), step):
                    to = slice(at, at + step)
                    yield pa.RecordBatch.from_arrays([pa.array(unit[to], pa.int64()), pa.array(node[to], pa.int64()), pa.array(own[to], pa.int64()), pa.array(tokens[to], pa.binary())], ["unit", "node", "label", "tokens"])

    return some.select("text", "node", "label", "units").mapInArrow(sets, "unit long, node long, label long, tokens binary")


def _verified(pairs: DataFrame, docs: DataFrame, nodes: DataFrame, size: int, percent: int) -> DataFrame:
    """The pairs that link: first those whose bound by finer bitmaps (a tenth of a
    set's bytes) reaches the threshold, then those of them whose sets do."""
    finer = staged(_tested(pairs, docs, nodes, size, percent, False), "finer")
    links = staged(_tested(finer, docs, nodes, size, percent, True), "links")
    discard(finer)
    return links


def _tested(pairs: DataFrame, docs: DataFrame, nodes: DataFrame, size: int, percent: int, exact: bool) -> DataFrame:
    """a, b of the pairs that pass, tested on whole sets or on bitmaps.

    A set travels once to each unit that tests it. A unit is the pairs of one a;
    an a of very many pairs has several units."""
    counts = pairs.groupBy("a").agg(F.count("*").alias("k"))
    dealt = staged(pairs.join(counts, "a").select("a", "b", F.xxhash64("a", F.pmod(F.xxhash64("b"), F.ceil(F.col("k") / UNIT_PAIRS))).alias("unit")), "dealt")
    ends = dealt.select("unit", F.explode(F.array("a", "b")).alias("node")).distinct()
    wanted = staged(ends.groupBy("node").agg(F.collect_list("unit").alias("units")).select("node", F.lit(0).cast("long").alias("label"), "units"), "wanted")
    members = _shipped(docs, nodes, wanted, 6, size, exact)
    deals = F.pmod(F.xxhash64("unit"), F.lit(_deals(nodes.join(ends, "node"), F.col("n") * (8 if exact else 1) + 64)))

    def test(left: pa.Table, right: pa.Table) -> pa.Table:
        have = {n: np.frombuffer(t, np.uint64) for n, t in zip(right["node"].to_pylist(), right["tokens"].to_pylist(), strict=True)}
        ok = []
        for x, y in zip(left["a"].to_pylist(), left["b"].to_pylist(), strict=True):
            x, y = have[x], have[y]
            if exact:
                ok.append(similar(x, y, percent))
            else:
                n, common = int(x[0] + y[0]), _most_common(x, y)
                ok.append(100 * common >= percent * (n - common))
        return left.select(["a", "b"]).filter(pa.array(ok, pa.bool_()))

    return dealt.withColumn("deal", deals).groupBy("deal").cogroup(members.withColumn("deal", deals).groupBy("deal")).applyInArrow(test, "a long, b long")


def _most_common(x: np.ndarray, y: np.ndarray) -> int:
    """The most tokens that two sets can share, by size and bitmap of each."""
    width = min(len(x), len(y)) - 1
    a, b = (np.bitwise_or.reduce(v[1:].reshape(-1, width), axis=0) for v in (x, y))
    both = int(np.bitwise_count(a & b).sum())
    return both + min(int(v[0]) - int(np.bitwise_count(m).sum()) for v, m in ((x, a), (y, b)))


def _mixed(named: DataFrame, found: DataFrame) -> DataFrame:
    """task, node, label of the tasks that hold several labels."""
    labelled = named.join(found, "node", "left").select("task", "node", F.coalesce("label", "node").alias("label"))
    mixed = labelled.groupBy("task").agg(F.min("label").alias("x"), F.max("label").alias("y")).filter("x <> y").select("task")
    return staged(labelled.join(mixed, "task"), "mixed")


def _together(rest: DataFrame, docs: DataFrame, nodes: DataFrame, size: int, exact: bool) -> DataFrame:
    """deal, unit, node, label, tokens: what the tasks of ``rest`` need of their nodes."""
    wanted = staged(rest.groupBy("node", "label").agg(F.collect_list("task").alias("units")), "wanted")
    values = -(-rest.count() // max(1, wanted.count())) + 4
    deals = _deals(nodes.join(rest, "node"), F.col("n") * (8 if exact else 1) + 64)
    return _shipped(docs, nodes, wanted, values, size, exact).withColumn("deal", F.pmod(F.xxhash64("unit"), F.lit(deals)))


def _narrowed(rest: DataFrame, docs: DataFrame, nodes: DataFrame, size: int, percent: int) -> DataFrame:
    """task, node: members that finer bitmaps still find in pairs of different labels."""

    def narrow(group: pa.Table) -> pa.Table:
        tasks, left = [], []
        for task, node, label, packed in _tasks_of(group, "unit", "label", "tokens"):
            sizes = np.array([int.from_bytes(x[:8], "little") for x in packed])
            found = node[np.unique(np.concatenate(tree_pairs(sizes, [x[8:] for x in packed], label, percent)[:2]))]
            tasks.append(np.full(len(found), task))
            left.append(found)
        return pa.table({"task": _flat(tasks), "node": _flat(left)})

    return _together(rest, docs, nodes, size, False).groupBy("deal").applyInArrow(narrow, "task long, node long")


def _closed(rest: DataFrame, docs: DataFrame, nodes: DataFrame, size: int, percent: int) -> DataFrame:
    """a, b: the links that join groups inside each task, fewer than its members."""

    def close(group: pa.Table) -> pa.Table:
        left, right = [], []
        for _, node, label, packed in _tasks_of(group, "unit", "label", "tokens"):
            sets = [np.frombuffer(x, np.uint64) for x in packed]
            x, y, over = tree_pairs(np.array([len(t) for t in sets]), [bitmap(t, 4) for t in sets], label, percent)
            order = np.argsort(-over, kind="stable")
            groups = Groups(label)
            for at in range(0, len(order), 65536):
                for a, b in zip(x[order[at : at + 65536]].tolist(), y[order[at : at + 65536]].tolist(), strict=True):
                    if groups.left > 1 and groups.apart(a, b) and similar(sets[a], sets[b], percent):
                        groups.join(a, b)
                        left.append(int(node[a]))
                        right.append(int(node[b]))
        return pa.table({"a": pa.array(left, pa.int64()), "b": pa.array(right, pa.int64())})

    return _together(rest, docs, nodes, size, True).groupBy("deal").applyInArrow(close, "a long, b long")


def _cells(large: DataFrame, percent: int) -> DataFrame:
    """task, node, n, bits, label of large blocks that hold several labels.

    A block's cells hold about PART nodes or PART_BYTES of sets at most: parts of
    one label that has as many, or whole smaller labels together. A task is a pair
    of cells, or one cell; pairs of cells of one label, or of sizes that can't
    link, make none."""
    weight = F.greatest(F.count("*") / PART, F.sum("n") * 8 / PART_BYTES).alias("weight")
    labels = large.groupBy("block", "label").agg(weight)
    blocks = labels.groupBy("block").agg(F.count("*").alias("labels"), F.sum(F.when(F.col("weight") < 0.5, F.col("weight")).otherwise(0.0)).alias("rest")).filter("labels > 1").drop("labels")
    own = F.when(F.col("weight") >= 0.5, F.xxhash64("label", F.pmod(F.xxhash64("node"), F.ceil("weight")))).otherwise(F.pmod(F.xxhash64("label"), F.greatest(F.lit(1), F.ceil("rest"))))
    placed = staged(large.join(labels, ["block", "label"]).join(blocks, "block").withColumn("cell", own).withColumn("alone", F.when(F.col("weight") >= 0.5, F.col("label"))), "placed")
    cells = placed.groupBy("block", "cell").agg(F.first("alone").alias("alone"), F.min("n").alias("low"), F.max("n").alias("high"))
    other = cells.select("block", F.col("cell").alias("cell2"), F.col("alone").alias("alone2"), F.col("low").alias("low2"), F.col("high").alias("high2"))
    fit = (F.col("high") * 100 >= F.col("low2") * percent) & (F.col("high2") * 100 >= F.col("low") * percent)
    pairs = cells.join(other, "block").filter((F.col("cell") <= F.col("cell2")) & fit & ~F.coalesce(F.col("alone") == F.col("alone2"), F.lit(False)))
    tasks = pairs.select("block", F.xxhash64("block", "cell", "cell2").alias("task"), F.explode(F.array_distinct(F.array("cell", "cell2"))).alias("cell"))
    return placed.join(tasks, ["block", "cell"]).select("task", "node", "n", "bits", "label")


def near_documents(docs: DataFrame, percent: int = 90, size: int = 3, digests: bool = False) -> DataFrame:
    """doc_id, n_shingles, node (its set), component_id (smallest doc_id reachable
    by links; its own where the set is empty) for each row of docs; with digests
    also digest (of the text, null as '') and label (the component itself, null
    where the set is empty), which tell rows and components of one doc_id apart."""
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    rows = rows.select("doc_id", F.xxhash64("text").alias("th"), "text")
    sketches = staged(_sets(rows.withColumn("digest", F.unhex(F.sha2("text", 256))) if digests else rows, size, percent, _late_tokens(rows, size, percent)), "sketches")
    whole = F.struct("doc_id", "th", "n", "first", "bits")
    nodes = staged(sketches.filter("node is not null").groupBy("node").agg(F.min_by(whole, F.struct("doc_id", "th")).alias("w")).select("node", "w.*"), "nodes")
    slim = nodes.select("node", "n", "bits")
    blocks = staged(_blocks(nodes, percent), "blocks")

    if percent <= 50:
        raise ValueError("sets that link must be less than twice as large as each other: percent above 50")

    # first round: small blocks whole, of large ones only pairs with the hub
    parts = F.ceil(F.col("k") / PART)
    large = blocks.filter(F.col("k") > STAR)
    starred = large.select("block", F.pmod(F.xxhash64("node"), parts).alias("part"), "node")
    hubs = large.filter("node = least").select("block", F.explode(F.sequence(F.lit(0).cast("long"), parts - 1)).alias("part"), "node")
    small = blocks.filter(F.col("k") <= STAR).select(F.col("block").alias("task"), "node", F.lit(False).alias("star"))
    stars = starred.unionByName(hubs).select(F.xxhash64("block", "part").alias("task"), "node", F.lit(True).alias("star"))
    first = small.unionByName(stars).join(slim, "node").withColumn("label", F.col("node"))
    met = staged(_candidates(first, percent, _deals(nodes, F.size("first") * (F.length("bits") + 40))), "pairs")
    pairs = staged(met.filter("a <> b").select("a", "b").distinct(), "pairs")
    links = _verified(pairs, rows, nodes, size, percent)
    found = components(links)
    named = met.filter("a = b").select("task", F.col("a").alias("node"))

    # second round: large blocks of several groups
    labelled = large.join(found, "node", "left").withColumn("label", F.coalesce("label", "node"))
    mixed = labelled.groupBy("block").agg((F.min("label") != F.max("label")).alias("mixed")).filter("mixed").select("block")
    if mixed.take(1):
        rest = _cells(labelled.join(mixed, "block").join(slim, "node").select("block", "node", "n", "bits", "label"), percent)
        again = staged(rest, "rest")
        more = staged(_candidates(again.withColumn("star", F.lit(False)), percent, _deals(again, F.length("bits") + 40)), "pairs")
        fresh = staged(more.filter("a <> b").select("a", "b").distinct().join(pairs, ["a", "b"], "left_anti"), "pairs")
        links = links.unionByName(_verified(fresh, rows, nodes, size, percent))
        found = components(links)
        named = named.unionByName(more.filter("a = b").select("task", F.col("a").alias("node")))

    # last round: what coarse bitmaps can't tell, by finer ones, then by the sets themselves
    rest = _mixed(named, found)
    if rest.take(1):
        left = staged(_narrowed(rest, rows, nodes, size, percent), "named")
        rest = _mixed(left, found)
        if rest.take(1):
            # nodes that tasks connect travel once, to one task if they fit
            stars = rest.groupBy("task").agg(F.min("node").alias("a")).join(rest, "task").select("a", F.col("node").alias("b"))
            whole = components(stars).withColumnRenamed("label", "block").join(rest.select("node", "label").distinct(), "node").join(slim, "node")
            tasks = staged(_cells(whole, percent).select("task", "node", "label"), "tasks")
            found = components(links.unionByName(staged(_closed(tasks, rows, nodes, size, percent), "links")))

    groups = sketches.filter("node is not null").select("node", "doc_id").join(found, "node", "left").withColumn("label", F.coalesce("label", "node"))
    smallest = groups.groupBy("label").agg(F.min("doc_id").alias("component_id"))
    by_node = sketches.filter("node is not null").select("node").distinct().join(found, "node", "left").withColumn("label", F.coalesce("label", "node")).join(smallest, "label").select("node", "component_id", "label")
    joined = sketches.select("doc_id", F.col("n").alias("n_shingles"), "node", *["digest"] * digests).join(by_node, "node", "left")
    return joined.select(restored(), "n_shingles", "node", F.when(F.coalesce("component_id", "doc_id") != NULL_ID, F.coalesce("component_id", "doc_id")).alias("component_id"), *["digest", "label"] * digests)


def op3_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_documents(table(prepare(spark), sf_dir, "documents")).select("doc_id", "n_shingles", "component_id")


_LOW = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
OP3_SQL = rf"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all({_LOW}, '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(w[i : i + least(3, len(w)) - 1], ' ') AS g
      FROM d, unnest(range(1, len(w) - least(3, len(w)) + 2)) AS t(i) WHERE len(w) > 0),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
links AS (SELECT x.doc_id AS a, y.doc_id AS b FROM s x JOIN s y ON x.g = y.g AND x.doc_id <> y.doc_id
          JOIN n nx ON nx.doc_id = x.doc_id JOIN n ny ON ny.doc_id = y.doc_id
          WHERE 10 * least(nx.n, ny.n) >= 9 * greatest(nx.n, ny.n)
          GROUP BY x.doc_id, y.doc_id, nx.n, ny.n HAVING 100 * count(*) >= 90 * (nx.n + ny.n - count(*))),
reach AS (SELECT doc_id AS a, doc_id AS b FROM d UNION SELECT reach.a, links.b FROM reach JOIN links ON reach.b = links.a)
SELECT d.doc_id, coalesce(n, 0)::BIGINT AS n_shingles, c.component_id FROM d LEFT JOIN n USING (doc_id)
JOIN (SELECT a AS doc_id, min(b) AS component_id FROM reach GROUP BY a) c USING (doc_id)
"""
