"""Near-duplicate groups by a chosen-path similarity join on word shingles.

A document is the set of its five-word shingles (A-Z lower-cased, words between white space; one to four words: the
whole sequence).  Documents with Jaccard similarity >= 0.75 are linked; a group is a connected component.

Plan, all tables, nothing on the driver but counts and convergence tests:

1. One scan gives set size, a 128-bit hash of the set and 64 minwise tokens.  Equal sets fall in one class and one
   representative (smallest doc_id) goes on; copies are never paired.
2. Trees: tree t branches at its root on minwise token t, so a linked pair stays together with probability >= 0.75;
   TREES independent trees miss a pair with probability <= 0.25^12 = 6e-8.  Nodes of one member vanish.
3. Every node links its members to its smallest member, after a check of the full sets.  Copies of one text so become a
   star of M - 1 edges, not M^2 pairs.
4. What is left are pairs in one node but in different components.  Nodes of at most LEAF members are compared
   exhaustively; larger ones branch again on BRANCH further tokens that the node chooses, so that trees stay independent
   below their roots (a pair is lost with probability 0.25^6 a level and tree), and a node
   that branching doesn't halve, or that is still large at MAX_DEPTH, is cut in blocks compared pair by pair, which is
   exact whatever the size.  A large node with one dominant component compares only the others with it, in blocks.
   The comparison has two parts, both vectorised inside a task: minwise tokens tell which members have a partner in
   another component at all (KEEP_AGREE of 64 tokens agree, 0.5; a pair at 0.75 fails that with probability 2e-6, and
   sizes must allow 0.75); for those the full sets meet, through an inverted index of the node, and what is emitted is a
   spanning forest of the exact links, never the pairs.
5. Components by alternating large-star and small-star steps on tables in the shared folder.

Skew: a root node may hold a third of all rows: its pivot comes from a partial aggregate, nodes with 1/1024 of all rows
are joined back by a broadcast of these (1024 at most), checks are dealt in chunks of about CHUNK partners a task.

Edge cases: null or empty text, or no word, gives an empty set: n_shingles 0, linked with nothing, its own component;
rows with the same doc_id count as one document (linked with each other through the id); null doc_id: never linked,
component_id null, kept; equal texts are one class; an empty table gives an empty result; further columns pass through
``survivors`` untouched.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import map_arrow
from ._common import BROADCAST_ROWS, groups_of, join_by_key, materialise
from ._text import _odd, buffers, distinct_rows, mix, shingles, texts_words

TOKENS = 64
TREES = 12
BRANCH = 6
LEAF = 2500
MAX_DEPTH = 3
CHUNK = 2000
KEEP_AGREE = TOKENS // 2
NEED, OF = 75, 100
FACTORS = _odd(61, TOKENS)
DIGEST = _odd(62, 4)
NODE = _odd(63, TOKENS + 1)


def row_sets(column: pa.Array):
    """For each group of rows: first row, end row, distinct shingle hashes (sorted in each row), set sizes."""
    data, offsets = buffers(column)
    for i, j, words, count, _, _ in texts_words(data, offsets):
        values, number = shingles(words, count)
        sets, _, sizes = distinct_rows(values, number)
        yield i, j, sets, sizes


def segment_min(values: np.ndarray, sizes: np.ndarray, empty: int) -> np.ndarray:
    out = np.full(len(sizes), empty, dtype=values.dtype)
    full = np.flatnonzero(sizes)
    if len(full):
        out[full] = np.minimum.reduceat(values, (np.cumsum(sizes) - sizes)[full])
    return out


def segment_sum(values: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    run = np.concatenate((np.zeros(1, values.dtype), np.cumsum(values, dtype=values.dtype)))
    ends = np.cumsum(sizes)
    return run[ends] - run[ends - sizes]


def _sign(batches):
    for batch in batches:
        size, low, high, tokens = [], [], [], []
        for i, j, sets, sizes in row_sets(batch.column(1)):
            size.append(sizes)
            low.append(segment_sum(mix(sets * DIGEST[0] + DIGEST[1]), sizes))
            high.append(segment_sum(mix(sets * DIGEST[2] + DIGEST[3]), sizes))
            own = np.empty((j - i, TOKENS), dtype=np.uint32)
            for k in range(TOKENS):
                own[:, k] = segment_min(sets * FACTORS[k], sizes, 0) >> np.uint64(32)
            tokens += [row.tobytes() for row in own]
        if size:
            cat = lambda x: pa.array(np.concatenate(x).view(np.int64), pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), cat(size), cat(low), cat(high), pa.array(tokens, pa.binary())], ["doc_id", "n", "low", "high", "tokens"])


def signatures(docs: DataFrame) -> DataFrame:
    return map_arrow(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), _sign, "doc_id long, n long, low long, high long, tokens binary")


def token_matrix(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), dtype=np.uint32).reshape(len(column), TOKENS)


def node_keys(tokens: np.ndarray, coordinate: np.ndarray, parents: np.ndarray | int = 0) -> np.ndarray:
    own = tokens[np.arange(len(tokens)), coordinate].astype(np.uint64)
    return mix(own * NODE[coordinate] + coordinate.astype(np.uint64) + np.asarray(parents).astype(np.uint64) * NODE[TOKENS]).view(np.int64)


def branching(parents: np.ndarray, k: int) -> np.ndarray:
    """The ``k``-th of BRANCH further tokens by which each node branches: consecutive ones from a place that it chooses."""
    further = TOKENS - TREES
    return TREES + ((mix(parents.copy()) % np.uint64(further)).astype(np.int64) + k) % further


def _roots(batches):
    for batch in batches:
        if batch.num_rows:
            m = token_matrix(batch.column(1))
            keys = np.concatenate([node_keys(m, np.full(len(m), t)) for t in range(TREES)])
            yield pa.RecordBatch.from_arrays([pa.array(keys), pa.concat_arrays([batch.column(0)] * TREES)], ["node", "rep"])


def _children(batches):
    """Members of large nodes (node, rep, comp, m, tokens) dealt to their children by BRANCH further tokens."""
    for batch in batches:
        if batch.num_rows:
            m, parents = token_matrix(batch.column(4)), batch.column(0).to_numpy().view(np.uint64)
            for k in range(BRANCH):
                yield pa.RecordBatch.from_arrays([pa.array(node_keys(m, branching(parents, k), parents)), *batch.columns[1:4]], ["node", "rep", "comp", "parent"])


def _plausible(batches):
    """Pairs whose minwise tokens and sizes allow a link: (a, b, tokens_a, tokens_b, n_a, n_b) -> (a, b)."""
    for batch in batches:
        if batch.num_rows:
            agree = (token_matrix(batch.column(2)) == token_matrix(batch.column(3))).sum(axis=1)
            x, y = batch.column(4).to_numpy(), batch.column(5).to_numpy()
            yield pa.RecordBatch.from_arrays([*batch.columns[:2]], ["a", "b"]).filter(pa.array((agree >= KEEP_AGREE) & (OF * np.minimum(x, y) >= NEED * np.maximum(x, y))))


def _partnered(batches):
    """Sorted members of cells (node, part, rep, comp, n, tokens): those with a plausible partner in another component."""
    for (node, part), table in groups_of(batches, 2):
        rep, comp, n = (table.column(i).to_numpy() for i in (2, 3, 4))
        if len(rep) < 2 or (comp == comp[0]).all():
            continue
        m = np.ascontiguousarray(token_matrix(table.column(5).combine_chunks()).T)
        good = np.zeros(len(rep), dtype=bool)
        for i in range(len(rep)):
            agree = np.zeros(len(rep), dtype=np.uint8)
            for k in range(TOKENS):
                agree += m[k] == m[k, i]
            mine = (agree >= KEEP_AGREE) & (comp != comp[i]) & (OF * np.minimum(n, n[i]) >= NEED * np.maximum(n, n[i]))
            if mine.any():
                good |= mine
                good[i] = True
        keep = np.flatnonzero(good)
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(keep), node)), pa.array(np.full(len(keep), part)), pa.array(rep[keep]), pa.array(comp[keep])], ["node", "part", "rep", "comp"])


def exact_links(sets: list[np.ndarray], comp: np.ndarray) -> list[tuple[int, int]]:
    """A spanning forest, over the given components, of the links between the sets; intersections are counted through
    an inverted index."""
    size = np.array([len(x) for x in sets])
    values, ids = np.unique(np.concatenate(sets), return_inverse=True)
    owner = np.repeat(np.arange(len(sets)), size)
    by_value = np.argsort(ids, kind="stable")
    posting, begin = owner[by_value], np.concatenate(([0], np.cumsum(np.bincount(ids, minlength=len(values)))))
    _, label = np.unique(comp, return_inverse=True)
    label, links, at = label.copy(), [], np.concatenate(([0], np.cumsum(size)))
    for i in range(len(sets)):
        own = ids[at[i] : at[i + 1]]
        count = begin[own + 1] - begin[own]
        reach = posting[np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count) + np.repeat(begin[own], count)]
        both = np.bincount(reach, minlength=len(sets))
        for j in np.flatnonzero((OF * both >= NEED * (size + size[i] - both)) & (label != label[i]) & (both > 0)):
            if label[j] != label[i]:
                links.append((i, int(j)))
                label[label == label[j]] = label[i]
    return links


def _join_exactly(batches):
    """Sorted (node, part, rep, comp, text): exact links between components of a cell."""
    for _, table in groups_of(batches, 2):
        rep, comp = table.column(2).to_numpy(), table.column(3).to_numpy()
        if (comp == comp[0]).all():
            continue
        sets = []
        for _, _, values, sizes in row_sets(table.column(4).combine_chunks()):
            sets += np.split(values, np.cumsum(sizes)[:-1])
        links = exact_links(sets, comp)
        yield pa.RecordBatch.from_arrays([pa.array([rep[i] for i, _ in links], pa.int64()), pa.array([rep[j] for _, j in links], pa.int64())], ["a", "b"])


def _verify(batches):
    """Sorted (a, chunk, role, b, text): role 0 holds the text of a, role 1 that of its partner b.  Emits the links."""
    key, own = None, []
    for batch in batches:
        a, chunk, role, b = (batch.column(i).to_numpy() for i in range(4))
        left, right = [], []
        for i, j, sets, sizes in row_sets(batch.column(4)):
            ends = np.cumsum(sizes)
            for r in range(j - i):
                k = i + r
                if (a[k], chunk[k]) != key:
                    key, own = (a[k], chunk[k]), []
                mine = sets[ends[r] - sizes[r] : ends[r]]
                if role[k] == 0:
                    own.append(mine)
                    continue
                for other in own:
                    if not len(other) or not len(mine):
                        continue
                    at = np.minimum(np.searchsorted(other, mine), len(other) - 1)
                    both = int((other[at] == mine).sum())
                    if OF * both >= NEED * (len(other) + len(mine) - both):
                        left.append(a[k])
                        right.append(b[k])
                        break
        yield pa.RecordBatch.from_arrays([pa.array(left, pa.int64()), pa.array(right, pa.int64())], ["a", "b"])


def texts_of(docs: DataFrame, ids: DataFrame, label: str) -> DataFrame:
    """(id, text) of the documents with these ids; if they are few, by a broadcast of the ids, so that no other text moves."""
    ids = materialise(ids, f"{label}-ids")
    few = ids.count() <= BROADCAST_ROWS
    return docs.select(F.col("doc_id").cast("long").alias("id"), "text").join(F.broadcast(ids) if few else ids, "id", "left_semi")


def verified(docs: DataFrame, pairs: DataFrame, label: str) -> DataFrame:
    """The pairs (a, b) whose full sets have the similarity."""
    chunks = pairs.groupBy("a").agg(F.ceil(F.count("*") / CHUNK).alias("chunks"))
    dealt = pairs.join(chunks, "a").select("a", F.pmod(F.xxhash64("b"), F.col("chunks")).cast("int").alias("chunk"), "b")
    dealt = materialise(dealt, f"{label}-dealt")
    wanted = dealt.select("a", "chunk", F.lit(1).alias("role"), "b", F.col("b").alias("id")).unionByName(
        dealt.select("a", "chunk").distinct().select("a", "chunk", F.lit(0).alias("role"), F.col("a").alias("b"), F.col("a").alias("id"))
    )
    rows = wanted.join(texts_of(docs, wanted.select("id").distinct(), label), "id").select("a", "chunk", "role", "b", "text")
    rows = rows.repartition(F.col("a"), F.col("chunk")).sortWithinPartitions("a", "chunk", "role", "b")
    return materialise(map_arrow(rows, _verify, "a long, b long").distinct(), label)


def components(links: DataFrame, label: str = "components") -> DataFrame:
    """(node, comp) for every node of ``links`` (a, b): comp is the smallest node of its component."""
    edges = materialise(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), f"{label}-0")
    seen, step = None, 0
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        small_least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(small_least, "u").select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct("u", F.col("m").alias("v")))).alias("e")).select("e.*").filter("u <> v")
        step += 1
        edges = materialise(small.distinct(), f"{label}-{step}")
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if seen == tuple(now):
            break
        seen = tuple(now)
    return edges.select(F.col("u").alias("node"), F.col("v").alias("comp")).unionByName(edges.select(F.col("v").alias("node"), F.col("v").alias("comp")).distinct())


def _cells_of(nodes: DataFrame, reps: DataFrame, comps: DataFrame) -> DataFrame | None:
    """Members (node, part, rep, comp) of the cells to compare, from root nodes (node, rep); None if no node holds two
    components."""
    columns = ["node", "part", "rep", "comp"]
    rows = nodes.join(comps, nodes.rep == comps.node_, "left").select("node", "rep", F.coalesce("comp", "rep").alias("comp"), F.lit(1 << 60).alias("parent"))
    out = None
    for depth in range(MAX_DEPTH + 1):
        by_comp = rows.groupBy("node", "comp").agg(F.count("*").alias("k"))
        stats = by_comp.groupBy("node").agg(F.sum("k").alias("m"), F.max(F.struct("k", F.col("comp").alias("c"))).alias("top"), F.count("*").alias("comps")).filter("comps > 1")
        stats = stats.select("node", "m", F.col("m").alias("weight"), F.col("top.c").alias("main"), (F.col("m") - F.col("top.k")).alias("others"))
        kept = materialise(join_by_key(rows, materialise(stats, f"stats-{depth}"), "node", "weight"), f"nodes-{depth}")
        if kept.isEmpty():
            break
        leaf = kept.filter(F.col("m") <= LEAF).withColumn("part", F.lit(0).cast("long")).select(*columns)
        large = kept.filter(F.col("m") > LEAF)
        few = F.col("others") <= LEAF // 2
        blocks = F.ceil((F.col("m") - F.col("others")) / (LEAF // 2)).cast("long")
        every = F.sequence(F.lit(0).cast("long"), blocks - 1)
        part = F.explode(F.when(F.col("comp") == F.col("main"), F.array(F.pmod(F.xxhash64("rep"), blocks))).otherwise(every))
        cells = leaf.unionByName(large.filter(few).withColumn("part", part).select(*columns))
        dense = F.lit(True) if depth == MAX_DEPTH else F.col("m") * 2 > F.col("parent")
        count = F.ceil(F.col("m") / (LEAF // 2)).cast("long")
        block = F.pmod(F.xxhash64("rep"), count)
        pair = F.explode(F.transform(F.sequence(F.lit(0).cast("long"), count - 1), lambda x: F.least(x, block) * count + F.greatest(x, block)))
        cells = cells.unionByName(large.filter(~few & dense).withColumn("part", pair).select(*columns))
        out = cells if out is None else out.unionByName(cells)
        large = large.filter(~few & ~dense)
        if depth == MAX_DEPTH or large.isEmpty():
            break
        tokens = large.join(reps.select("rep", "tokens"), "rep").select("node", "rep", "comp", "m", "tokens")
        rows = map_arrow(tokens, _children, "node long, rep long, comp long, parent long").distinct()
    return out


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: a row for each row of ``docs``."""
    signed = materialise(signatures(docs), "signed")
    linkable = signed.filter("n > 0 AND doc_id IS NOT NULL")
    classes = materialise(linkable.groupBy("low", "high", "n").agg(F.min("doc_id").alias("rep")), "classes")
    # rows that share a doc_id belong together whatever their sets
    shared = linkable.groupBy("doc_id").agg(F.count("*").alias("k")).filter("k > 1").select("doc_id")
    by_id = linkable.join(shared, "doc_id").join(classes, ["low", "high", "n"]).select(F.col("doc_id").alias("a"), F.col("rep").alias("b")).filter("a <> b")
    reps = materialise(classes.join(signed.select("doc_id", "low", "high", "n", "tokens"), ["low", "high", "n"]).filter("doc_id = rep").select("rep", "n", "tokens").dropDuplicates(["rep", "tokens"]), "reps")
    roots = map_arrow(reps.select("rep", "tokens"), _roots, "node long, rep long").distinct()
    pivots = materialise(roots.groupBy("node").agg(F.min("rep").alias("pivot"), F.count("*").alias("m")).filter("m > 1"), "pivots")
    nodes = materialise(join_by_key(roots, pivots, "node", "m").select("node", "rep", "pivot"), "roots")
    stars = nodes.filter("rep <> pivot").select(F.col("pivot").alias("a"), F.col("rep").alias("b")).distinct()
    one, two = reps.toDF("a", "n_a", "tokens_a"), reps.toDF("b", "n_b", "tokens_b")
    stars = map_arrow(stars.join(one, "a").join(two, "b").select("a", "b", "tokens_a", "tokens_b", "n_a", "n_b"), _plausible, "a long, b long").distinct()
    links = verified(docs, materialise(stars, "stars"), "links-0").unionByName(by_id)
    comps = components(links, "c0")
    cells = _cells_of(nodes.select("node", "rep"), reps, comps.withColumnRenamed("node", "node_"))
    if cells is not None:
        members = cells.join(reps, "rep").select("node", "part", "rep", "comp", "n", "tokens").repartition("node", "part").sortWithinPartitions("node", "part")
        partnered = materialise(map_arrow(members, _partnered, "node long, part long, rep long, comp long").distinct(), "partnered")
        full = partnered.join(texts_of(docs, partnered.select(F.col("rep").alias("id")).distinct(), "partnered"), F.col("rep") == F.col("id"))
        full = full.select("node", "part", "rep", "comp", "text").repartition("node", "part").sortWithinPartitions("node", "part")
        more = materialise(map_arrow(full, _join_exactly, "a long, b long").distinct(), "links-1")
        if not more.isEmpty():
            comps = components(links.unionByName(more), "c1")
    named = classes.join(comps, classes.rep == comps.node, "left").select("low", "high", "n", F.coalesce("comp", "rep").alias("component_id"))
    joined = signed.join(named, ["low", "high", "n"], "left")
    component: Column = F.when(F.col("doc_id").isNull(), F.lit(None).cast("long")).otherwise(F.coalesce("component_id", "doc_id"))
    return joined.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id")).withColumn(
        "kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True))
    )


def survivors(docs: DataFrame) -> DataFrame:
    """``docs`` without the documents of a group other than its smallest doc_id."""
    gone = near_duplicates(docs).filter(~F.col("kept")).select(F.col("doc_id").alias("_gone")).distinct()
    return docs.join(gone, docs.doc_id == gone._gone, "left_anti")
