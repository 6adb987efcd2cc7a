"""Near-duplicate classes by an LSH forest of MinHash signatures, links confirmed on full shingle sets."""

from __future__ import annotations

from collections import deque
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W
from pyspark.sql.functions import pandas_udf

from .common import components, only, ship, staged, trim, unstage
from .text_kernels import WHITE, Words, mix, slices

_rng = np.random.default_rng(77)
_MUL = _rng.integers(1, 1 << 31, 4096, dtype=np.uint32) * np.uint32(2) + np.uint32(1)
_ADD = _rng.integers(0, 1 << 32, 4096, dtype=np.uint32)


def shingle_sets(docs: list[bytes], words: int) -> tuple[np.ndarray, np.ndarray]:
    """(values, first): per document its distinct shingle hashes, ascending; fewer words make one shingle."""
    w = Words(docs, WHITE)
    n = np.diff(w.first)
    at, h = w.windows(words)
    doc = np.searchsorted(w.first, at, "right") - 1
    short = np.flatnonzero((n > 0) & (n < words))
    if len(short):
        one = [mix(np.array([np.bitwise_xor.reduce(mix(w.hash[w.first[d] : w.first[d + 1]] + np.arange(n[d], dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))) + np.uint64(n[d])], np.uint64))[0] for d in short]
        doc, h = np.concatenate([doc, short]), np.concatenate([h, np.array(one, np.uint64)])
    order = np.lexsort((h, doc))
    doc, h = doc[order], h[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
    doc, h = doc[new], h[new]
    return h, np.searchsorted(doc, np.arange(len(docs) + 1))


def signatures(h: np.ndarray, first: np.ndarray, hashes: int) -> np.ndarray:
    """MinHash values, one row for each document that has shingles."""
    full = np.flatnonzero(np.diff(first))
    out = np.zeros((len(first) - 1, hashes), np.uint32)
    if len(full):
        lo, hi = (h >> np.uint64(32)).astype(np.uint32), h.astype(np.uint32)
        tmp, starts = np.empty_like(lo), first[full]
        for j in range(hashes):
            np.multiply(lo, _MUL[j], out=tmp)
            tmp += _ADD[j]
            tmp ^= hi
            tmp *= _MUL[hashes + j]
            out[full, j] = np.minimum.reduceat(tmp ^ (tmp >> np.uint32(15)), starts)
    return out


def _signer(words: int, hashes: int):
    @pandas_udf("n long, digest binary, sig binary")
    def run(texts: pd.Series) -> pd.DataFrame:
        import hashlib

        only("neardup")
        n, digest, sig = [], [], []
        for _, docs in slices(texts):
            h, first = shingle_sets(docs, words)
            s = signatures(h, first, hashes)
            for d in range(len(docs)):
                size = int(first[d + 1] - first[d])
                n.append(size)
                digest.append(hashlib.blake2b(h[first[d] : first[d + 1]].tobytes(), digest_size=16).digest() if size else None)
                sig.append(s[d].tobytes() if size else None)
        trim()
        return pd.DataFrame({"n": n, "digest": digest, "sig": sig})

    return run


def _setter(words: int, hashes: int):
    """Column function: text, digest -> bytes of the shingle set and its signature; null where the set has another digest."""

    @pandas_udf("set binary, sig binary")
    def run(texts: pd.Series, digests: pd.Series) -> pd.DataFrame:
        import hashlib

        only("neardup")
        out = []
        for at, docs in slices(texts):
            h, first = shingle_sets(docs, words)
            s = signatures(h, first, hashes)
            for d in range(len(docs)):
                data = h[first[d] : first[d + 1]].tobytes()
                same = hashlib.blake2b(data, digest_size=16).digest() == digests.iloc[at + d]
                out.append((data, s[d].tobytes()) if same else (None, None))
        trim()
        return pd.DataFrame(out, columns=["set", "sig"])

    return run


def depths(similarity: float, trees: int, miss: float) -> tuple[int, int]:
    """(shallowest, deepest) common prefix to ask for.

    At the deepest a pair at `similarity` shares no prefix in any tree with probability `miss` at most; one
    value less is asked for wherever few rows share it.
    """
    deep = max([k for k in range(1, 65) if (1 - similarity**k) ** trees <= miss], default=1)
    return max(1, deep - 1), deep


def common_prefix(keys: np.ndarray) -> np.ndarray:
    """Length of the longest common prefix of each row (a sorted signature order) and the row before it."""
    return np.cumprod(keys[1:] == keys[:-1], axis=1).sum(axis=1)


def neighbours(keys: np.ndarray, shallow: int, deep: int, crowd: int) -> np.ndarray:
    """Whether each row but the first is a candidate of the row before it, in one sorted order.

    Rows that share their first values are a region.  A region of more than `crowd` rows is split by the next
    value, and again, while the depth allows; then whoever shares a region with the row before is its candidate.
    """
    lcp = common_prefix(keys)
    need = np.full(len(lcp), shallow)
    for k in range(shallow, deep):
        region = np.cumsum(np.concatenate([[True], lcp < k])) - 1
        crowded = (np.bincount(region) > crowd)[region[1:]]
        need[crowded & (lcp >= k)] = k + 1
    return lcp >= need


def _binary(column: pa.Array, width: int) -> np.ndarray:
    """A column of byte strings of equal width as rows of 32-bit values."""
    return np.frombuffer(b"".join(column.to_pylist()), np.uint32).reshape(-1, width // 4)


def _walker(shallow: int, deep: int, crowd: int):
    """Candidate edges along the rows (tree, key, id) of a sorted partition, and its first and last row."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last = None

        def rows(a, b, tree=None, key=None) -> pa.RecordBatch:
            n = len(a)
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(tree if tree is not None else [None] * n, pa.int32()), pa.array(key or [None] * n, pa.binary())], names=["a", "b", "tree", "key"])

        for batch in batches:
            if not batch.num_rows:
                continue
            tree, node = batch.column("tree").to_numpy(), batch.column("id").to_numpy()
            key = np.hstack([tree[:, None].astype(np.uint32), _binary(batch.column("key"), 4 * deep)])
            if last is None:
                yield rows(node[:1], [0], tree[:1], [key[0, 1:].tobytes()])
            else:
                key, node = np.vstack([last[0], key]), np.concatenate([last[1], node])
            joined = neighbours(key, shallow + 1, deep + 1, crowd)
            run = np.concatenate([[0], np.cumsum(~joined)])
            least = np.minimum.reduceat(node, np.searchsorted(run, np.arange(run[-1] + 1)))[run]
            at = np.flatnonzero(least != node)
            yield rows(least[at], node[at])
            last = key[-1:], node[-1:]
        if last is not None:
            yield rows(last[1], [1], last[0][:, 0].astype(np.int32), [last[0][0, 1:].tobytes()])

    return run


def forest_order(df: DataFrame) -> DataFrame:
    """Rows (tree, key, id, ...) in one global order, dealt by ranges of it: a region that many rows share spans many tasks."""
    return df.repartitionByRange("tree", "key", "id").sortWithinPartitions("tree", "key", "id")


def in_trees(sig: Column, trees: int, deep: int) -> Column:
    """Array of (tree, key): the signature's values by tree."""
    return F.transform(F.sequence(F.lit(0), F.lit(trees - 1)), lambda t: F.struct(t.alias("tree"), F.substring(sig, t * (4 * deep) + 1, F.lit(4 * deep)).alias("key")))


def candidates(sigs: DataFrame, trees: int, shallow: int, deep: int, crowd: int) -> DataFrame:
    """(a, b): candidate links of sigs(id, sig) from the sorted orders of all trees; staged.

    Inside a run of candidates all point at its least id, which connects the same rows by shorter paths.
    """
    places = forest_order(sigs.select("id", F.explode(in_trees(F.col("sig"), trees, deep)).alias("p")).select("p.tree", "p.key", "id"))
    walked = staged(places.mapInArrow(_walker(shallow, deep, crowd), "a long, b long, tree int, key binary"), "near-walk")
    # first and last rows of the partitions: two for each task, so this order is small whatever the input
    ends = walked.where("key is not null")
    w = W.partitionBy(F.lit(0)).orderBy("tree", "key", "a", "b")
    head = F.substring("key", 1, 4 * shallow)
    over = ends.select("a", F.lag("a").over(w).alias("b"), ((F.lag("tree").over(w) == F.col("tree")) & (F.lag(head).over(w) == head)).alias("same")).where("same and a <> b")
    out = walked.where("key is null").select("a", "b").unionByName(over.select("a", "b"))
    out._staged_path = walked._staged_path
    return out


def intersections(sets: list[np.ndarray], rare: int = 8) -> np.ndarray:
    """Sizes of all pairwise intersections: values held by few sets are counted pair by pair, the others by a matrix product."""
    m = len(sets)
    owner = np.repeat(np.arange(m), [len(s) for s in sets])
    values = np.concatenate(sets) if m else np.zeros(0, np.uint64)
    by = np.argsort(values, kind="stable")
    values, owner = values[by], owner[by]
    first = np.flatnonzero(np.concatenate([[True], values[1:] != values[:-1]])) if len(values) else np.zeros(0, int)
    count = np.diff(first, append=len(values))
    out = np.zeros(m * m, np.int64)
    for c in range(2, rare + 1):
        at = first[count == c]
        for i in range(c):
            for j in range(i + 1, c):
                out += np.bincount(owner[at + i] * m + owner[at + j], minlength=m * m)
    out = out.reshape(m, m)
    out += out.T
    often = np.flatnonzero(count > rare)
    step = 4096
    for k in range(0, len(often), step):
        part = often[k : k + step]
        x = np.zeros((m, len(part)), np.float32)
        n = count[part]
        at = np.repeat(first[part] - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())
        x[owner[at], np.repeat(np.arange(len(part)), n)] = 1
        out += (x @ x.T).astype(np.int64)
    return out


def spanning(linked: np.ndarray) -> list[tuple[int, int]]:
    """Edges (root, node) that connect the same nodes as a symmetric boolean matrix does."""
    left = linked.any(axis=1)
    out = []
    while left.any():
        root = int(left.argmax())
        reach = np.zeros(len(left), bool)
        reach[root] = True
        edge = reach
        while edge.any():
            edge = linked[edge].any(axis=0) & ~reach
            reach = reach | edge
        out += [(root, int(i)) for i in np.flatnonzero(reach) if i != root]
        left &= ~reach
    return out


def _linked(sets: list[np.ndarray], percent: int) -> np.ndarray:
    n = np.array([len(s) for s in sets], np.int64)
    both = intersections(sets)
    linked = (100 * both >= percent * (n[:, None] + n[None, :] - both)) & (both > 0)
    np.fill_diagonal(linked, False)
    return linked


def _edges(ids: np.ndarray, linked: np.ndarray) -> pd.DataFrame:
    by = np.argsort(ids, kind="stable")
    ids, linked = ids[by], linked[by][:, by]
    edges = spanning(linked)
    return pd.DataFrame({"a": [ids[x] for x, _ in edges], "b": [ids[y] for _, y in edges]}).astype("int64")


def _family_links(percent: int):
    """Spanning edges of the links inside one family, from full sets."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        only("neardup")
        return _edges(rows.id.to_numpy(), _linked([np.frombuffer(s, np.uint64) for s in rows.set], percent))

    return run


def _neighbour_links(percent: int, back: int):
    """Links of each row (tree, id, set) of a sorted partition with the `back` rows before it, from full sets."""

    def run(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        only("neardup")
        last: deque = deque(maxlen=back)
        for pdf in frames:
            a, b = [], []
            for tree, node, data in zip(pdf.tree.tolist(), pdf.id.tolist(), pdf.set):
                mine = np.frombuffer(data, np.uint64)
                for t, other, theirs in last:
                    if t == tree and other != node and 100 * min(len(mine), len(theirs)) >= percent * max(len(mine), len(theirs)):
                        both = len(np.intersect1d(mine, theirs, assume_unique=True))
                        if 100 * both >= percent * (len(mine) + len(theirs) - both):
                            a.append(node)
                            b.append(other)
                last.append((tree, node, mine.copy()))
            yield pd.DataFrame({"a": a, "b": b}).astype("int64")

    return run


def _block_links(percent: int):
    """Spanning edges of the links between rows of different known classes in two blocks, from full sets."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        only("neardup")
        known = rows.known.to_numpy()
        linked = _linked([np.frombuffer(s, np.uint64) for s in rows.set], percent)
        return _edges(rows.id.to_numpy(), linked & (known[:, None] != known[None, :]))

    return run


def salted(df: DataFrame, small: DataFrame, key: str, by: str, salt: int = 16) -> DataFrame:
    """df left-joined with `small` (one row for each key); the rows of one key are dealt to `salt` tasks by a hash of `by`."""
    wide = small.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
    return df.withColumn("__salt", F.pmod(F.xxhash64(by), F.lit(salt)).cast("int")).join(wide, [key, "__salt"], "left").drop("__salt")


def _crowded_links(sets: DataFrame, percent: int, trees: int, deep: int, walks: int, back: int, block_bytes: int, block_rows: int) -> DataFrame:
    """(a, b) that connect all links inside crowded families; sets: (id, family, set, sig), staged.

    First each row is confirmed against its neighbours in `walks` of the sorted orders; what that connects
    are known classes, and a crowd of copies is one such class.  Then only rows of different known classes
    have to meet: a class of many rows has blocks of its own, the others of a family share blocks, and every
    two blocks meet but those of one class.
    """
    order = forest_order(sets.select(F.explode(in_trees(F.col("sig"), walks, deep)).alias("p"), "id", "set").select("p.tree", "p.key", "id", "set"))
    near = staged(order.select("tree", "id", "set").mapInPandas(_neighbour_links(percent, back), "a long, b long"), "near-links")
    known = components(near)
    member = sets.select("id", "family", F.octet_length("set").alias("bytes"))
    member = staged(member.join(known, member.id == known.node, "left").select("id", "family", F.coalesce("component", "id").alias("known"), "bytes"), "near-known")
    unstage(near)

    def blocks(n: Column, size: Column) -> Column:
        return F.greatest(F.ceil(n / block_rows), F.ceil(size / block_bytes)).cast("int")

    classes = member.groupBy("family", "known").agg(F.count(F.lit(1)).alias("n"), F.sum("bytes").alias("size"))
    classes = classes.withColumn("own", (F.col("n") > block_rows) | (F.col("size") > block_bytes)).withColumn("blocks", blocks(F.col("n"), F.col("size")))
    split = classes.groupBy("family").agg(F.count(F.lit(1)).alias("classes")).where("classes > 1").select("family")
    classes = staged(classes.join(split, "family", "left_semi"), "near-classes")
    rest = classes.where("not own").groupBy("family").agg(blocks(F.sum("n"), F.sum("size")).alias("blocks"))
    own = classes.where("own").select("known", "blocks")
    few = classes.where("not own").select("known", "family").join(rest, "family").select("known", "blocks")
    where = own.withColumn("owner", F.col("known")).unionByName(few.withColumn("owner", F.lit(None).cast("long")))
    placed = salted(member.select("id", "family", "known"), where, "known", "id").where("blocks is not null")
    deal = F.pmod(F.xxhash64("id"), F.col("blocks"))
    placed = staged(placed.select("id", "family", "known", "owner", F.xxhash64("family", F.coalesce("owner", F.lit(-1)), deal).alias("block")), "near-placed")
    ends = placed.select("family", "block", "owner").distinct()
    other = ends.select("family", F.col("block").alias("j"), F.col("owner").alias("whose"))
    pairs = ends.withColumnRenamed("block", "i").join(other, "family").where("i <= j and (owner is null or whose is null or owner <> whose)").select("i", "j")
    pairs = staged(pairs, "near-pairs")
    here = pairs.select(F.col("i").alias("block"), "i", "j").unionByName(pairs.where("i < j").select(F.col("j").alias("block"), "i", "j"))
    met = placed.select("id", "known", "block").join(here, "block").join(sets.select("id", "set"), "id").select("i", "j", "id", "known", "set")
    links = staged(met.groupBy("i", "j").applyInPandas(_block_links(percent), "a long, b long"), "near-links")
    unstage(classes, placed, pairs)
    out = links.unionByName(known.select(F.col("node").alias("a"), F.col("component").alias("b")).where("a <> b"))
    out._parts = (links, known, member)
    return out


def near_duplicates(docs: DataFrame, percent: int = 85, words: int = 5, trees: int = 24, miss: float = 2e-5, crowd: int = 32, walks: int = 3, back: int = 4, block_bytes: int = 8 << 20, block_rows: int = 500) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for each row of docs(doc_id, text).

    Two documents link if 100 * intersection >= `percent` * union of their sets of `words`-word shingles;
    a component is what links reach, named by its least doc_id, and that row is kept.

    1. Equal sets become one node (a digest of the set), so copies are never paired.
    2. An LSH forest: each of `trees` orders sorts the nodes by a tuple of MinHash values.  Neighbours in an order
       are candidates by their longest common prefix; where more than `crowd` rows share a prefix a longer one
       is asked for.  The longest is so chosen that a linked pair is missed in all trees with probability `miss` at most.
    3. Candidates make families (what they connect).  In a family of at most `block_rows` members all sets
       meet in one task.  A larger one is met by parts, see _crowded_links.  Links are decided on full sets,
       and tasks return spanning edges of them, not the pairs.
    4. The components of these links are the classes.  Nothing is capped or sampled.

    Texts that are null, empty or without words link with nothing and are kept.  Rows with a null id form
    no node; they carry the component of an equal set, or null, and are kept.  Repeated rows share the component;
    an id that repeats with different texts links whatever any of them links with.  The result is staged.
    """
    ship(docs.sparkSession)
    shallow, deep = depths(percent / 100, trees, miss)
    hashes = trees * deep
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text"))
    signed = base.select("doc_id", _signer(words, hashes)(F.col("text")).alias("s"))
    rows = staged(signed.select("doc_id", F.col("s.n").alias("n"), F.col("s.digest").alias("digest"), F.col("s.sig").alias("sig")), "near-sigs")
    real = rows.where("digest is not null and doc_id is not null")
    nodes = staged(real.groupBy("digest").agg(F.min("doc_id").alias("id"), F.max("n").alias("n"), F.min("sig").alias("sig")), "near-nodes")

    edges = candidates(nodes.select("id", "sig"), trees, shallow, deep, crowd)
    reached = components(edges)
    unstage(edges)
    member = reached.select(F.col("node").alias("id"), F.col("component").alias("family")).join(nodes.select("id", "digest", "n"), "id")
    sizes = member.groupBy("family").agg(F.count(F.lit(1)).alias("members"), F.sum("n").alias("values"))
    crowds = sizes.where((F.col("members") > block_rows) | (F.col("values") * 8 > block_bytes)).select("family", F.lit(True).alias("crowded"))
    member = staged(salted(member.select("id", "digest", "family"), crowds, "family", "id").fillna(False, ["crowded"]), "near-families")
    unstage(reached)

    if not real.groupBy("doc_id").count().where("count > 1").isEmpty():
        base = base.dropDuplicates(["doc_id", "text"])
    is_crowded = not member.where("crowded").isEmpty()
    made = base.hint("merge").join(member, base.doc_id == member.id).select("id", "family", "crowded", _setter(words, hashes if is_crowded else 0)(F.col("text"), F.col("digest")).alias("s"))
    sets = made.where("s.set is not null").select("id", "family", "crowded", F.col("s.set").alias("set"), F.col("s.sig").alias("sig"))
    parts = []
    if is_crowded:
        sets = staged(sets, "near-sets")
        links = _crowded_links(sets.where("crowded"), percent, trees, deep, walks, back, block_bytes, block_rows)
        parts += [sets, *links._parts]
    small = sets.where("not crowded").groupBy("family").applyInPandas(_family_links(percent), "a long, b long")
    every = small.unionByName(links) if is_crowded else small
    final = components(every)

    named = nodes.join(final, nodes.id == final.node, "left").select("digest", F.coalesce("component", "id").alias("component_id"))
    out = salted(rows.select("doc_id", "n", "digest"), named, "digest", "doc_id")
    comp_id = F.coalesce("component_id", "doc_id")
    out = staged(out.select("doc_id", F.col("n").alias("n_shingles"), comp_id.alias("component_id"), F.coalesce(F.col("doc_id") == comp_id, F.lit(True)).alias("kept")), "near-final")
    unstage(rows, nodes, member, final, *parts)
    return out


def drop_near_duplicates(docs: DataFrame, percent: int = 80, words: int = 5) -> DataFrame:
    """docs (same columns) with one document of each near-duplicate component.

    An id that repeats keeps one row, the one whose text comes first in the order of a hash.  Rows with a null id,
    and texts without words, all stay.
    """
    gone = near_duplicates(docs, percent, words).where("not kept").select(F.col("doc_id").alias("__gone")).distinct()
    left = docs.join(gone, docs["doc_id"] == gone["__gone"], "left_anti")
    twice = docs.groupBy(F.col("doc_id").alias("__twice")).count().where("count > 1 and __twice is not null").select("__twice")
    again = left.join(twice, left["doc_id"] == twice["__twice"], "left_semi")
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    one = again.groupBy(F.col("doc_id").alias("__id")).agg(F.min_by(whole, F.struct(F.xxhash64("text"), F.col("text"))).alias("__row")).select("__row.*")
    return left.join(twice, left["doc_id"] == twice["__twice"], "left_anti").unionByName(one)
