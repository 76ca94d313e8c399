"""N-gram Jaccard join by a token-group matrix, exact for every pair.

Texts with one shingle set are one node. Every node orders its shingles by hash and shows a prefix long enough that
two linked nodes share at least `need` shown shingles (a fixed share of their size), not just one.

1. Groups: every shingle's hub is the smallest node that shows it; a node joins the hubs that share `need` shown
   shingles with it, and theirs. Similar texts come together; nothing depends on how well.
2. Matrix: for each shingle, the groups whose union of shown shingles has it, with their members' range of sizes.
   Counting a node's shown shingles in a group's union bounds its overlap with any member from above; only groups
   that reach `need` and whose sizes fit are opened.
3. Shingles in more than `heavy` groups (a passage in many unlike texts) are not looked up: a node with few of them
   lowers its bound by their number. Nodes of which they make up all of `need` are hot and ask nothing here. A pair
   with a node that is not hot is found when that one asks; pairs of hot nodes go through the same steps again among
   their own kind, with their whole sets shown, where a passage weighs less. Nodes that are hot even there look up
   their rarest shingles alone, so many that a partner cannot lack them all. So no link is lost, and a shingle of many
   groups is met only by nodes that have too few rarer ones.
4. Opening: members and queries meet in tasks of bounded size, where overlaps are counted exactly over the members'
   postings and only a spanning forest of the links is written. In a group larger than a task, blocks first meet
   common pivots; then only nodes outside the group's largest component meet the other blocks.

Defined results: null, empty and wordless texts have empty sets, link with nothing and are their own component;
component_id is the smallest id of the component, null where it has null ids alone. Where a stage keeps one document of
a component, rows with its smallest id stay; of a component of null ids the rows of one text stay. Sets are told apart
by 128 bits: different sets with one 64-bit node get nodes of their own. Shared shingles are counted by 64-bit hashes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from fewpass.llm.common import CHUNK_BYTES, SLICE_ROWS, chunks, light, rest, small_side, stage, text_bytes
from fewpass.llm.components import components
from fewpass.llm.shingles import set_keys, shingle_sets
from fewpass.llm.suffixes import _mix

#: Words in a shingle, least similarity in percent, and how much longer than needed a prefix is, as a share of the set.
WORDS, PERCENT, SLACK = 4, 85, 0.15
#: Groups beyond which a shingle is not looked up, nodes that meet in one task, and pivots of an oversize group.
HEAVY, BLOCK, PIVOTS = 16, 1024, 64
#: The second time nodes already join a hub with one part in LOOSE of `need`, since groups of texts made of the same
#: pieces are cheaper to open than to tell apart. Nodes hot there ask with the shingles that a partner may lack and
#: with SPARE of these more, all of which a partner must have.
LOOSE, SPARE = 8, 0.5
#: Sets that may share a 64-bit node with another one; 3 * 10^10 sets have some 24 such pairs.
CLASHES = 100_000


def prefix_length(n: np.ndarray, percent: int) -> np.ndarray:
    return n + (-percent * n // 100) + np.ceil(SLACK * n).astype(np.int64)


def need(n, percent: int, slack: float):
    """Shown shingles that a node of size n shares at least with any partner: a partner has at least percent of its size."""
    return F.greatest(F.lit(1), F.floor(n * (slack * percent / 100) - 1e-9)).cast("long")


def _sets(batch: pa.RecordBatch, at: int, words: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    raw, offsets = text_bytes(batch.column(at))
    for a, b in chunks(offsets, CHUNK_BYTES):
        own = offsets[a : b + 1]
        yield a, *shingle_sets(raw[own[0] : own[-1]], own - own[0], words)


def _nodes(texts: DataFrame, words: int) -> DataFrame:
    """(id, th, n, node, check): the size of each row's set and two hashes of it."""
    kind = texts.schema["id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for a, hashes, offsets in _sets(b, 1, words):
                node, check = set_keys(hashes, offsets)
                yield pa.RecordBatch.from_arrays([b.column(0).slice(a, len(node)), b.column(2).slice(a, len(node)), pa.array(np.diff(offsets)), pa.array(node), pa.array(check)], names=["id", "th", "n", "node", "check"])

    return texts.mapInArrow(light(run), f"id {kind}, th long, n long, node long, check long")


def _renamed(nodes: DataFrame) -> dict[tuple[int, int], int]:
    """{(node, check): node of its own} for different sets that share a node; almost always empty."""
    shared = nodes.where("n > 0").groupBy("node").agg(F.min("check").alias("low"), F.max("check").alias("high")).where("low <> high").select("node")
    pairs = [(r["node"], r["check"]) for r in nodes.where("n > 0").join(stage(shared, "clashes"), "node").select("node", "check").distinct().limit(CLASHES + 1).collect()]
    if len(pairs) > CLASHES:
        raise RuntimeError("far too many sets share a 64-bit hash; change the constants of set_keys")
    for salt in range(64) if pairs else ():
        own = _mix(np.array([(p ^ (3 * c) ^ salt) % (1 << 64) for p, c in pairs], np.uint64)).view(np.int64).tolist()
        if len(set(own)) == len(own) and nodes.where(F.col("node").isin(own)).isEmpty():
            return dict(zip(pairs, own, strict=True))
    return {}


def _own_keys(hashes: np.ndarray, offsets: np.ndarray, renamed: dict[tuple[int, int], int]) -> np.ndarray:
    node, check = set_keys(hashes, offsets)
    if renamed:
        node = np.array([renamed.get(x, x[0]) for x in zip(node.tolist(), check.tolist(), strict=True)], np.int64)
    return node


def _shown(texts: DataFrame, words: int, percent: int, renamed: dict[tuple[int, int], int]) -> DataFrame:
    """(token, node, n): the shown shingles of every node, once for each task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for b in batches:
            for _, hashes, offsets in _sets(b, 1, words):
                node = _own_keys(hashes, offsets, renamed)
                n = np.diff(offsets)
                new = np.zeros(len(n), bool)
                for i, k in enumerate(node.tolist()):
                    if n[i] and k not in seen:
                        seen.add(k)
                        new[i] = True
                if len(seen) > 1_000_000:
                    seen.clear()
                shown = np.where(new, prefix_length(n, percent), 0)
                owner = np.repeat(np.arange(len(n)), n)
                keep = np.arange(len(hashes)) - offsets[owner] < shown[owner]
                yield pa.RecordBatch.from_arrays([pa.array(hashes[keep].view(np.int64)), pa.array(node[owner[keep]]), pa.array(n[owner[keep]].astype(np.int32))], names=["token", "node", "n"])

    return texts.mapInArrow(light(run), "token long, node long, n int")


def _forest(a: list[np.ndarray], b: list[np.ndarray], nodes_a: np.ndarray, nodes_b: np.ndarray, percent: int) -> list[tuple[int, int]]:
    """A spanning forest of the links between sets a and sets b (the same list for links inside), by counting over b's postings."""
    if not a or not b:
        return []
    sizes = np.array([len(x) for x in b])
    tokens, inverse = np.unique(np.concatenate(b), return_inverse=True)
    order = np.argsort(inverse, kind="stable")
    owner = np.repeat(np.arange(len(b)), sizes)[order]
    start = np.concatenate(([0], np.cumsum(np.bincount(inverse, minlength=len(tokens)))))
    root: dict[int, int] = {}

    def find(x: int) -> int:
        while root.setdefault(x, x) != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    out = []
    for x, own in zip(nodes_a.tolist(), a, strict=True):
        at = np.searchsorted(tokens, own)
        at = at[tokens[np.minimum(at, len(tokens) - 1)] == own]
        lengths = start[at + 1] - start[at]
        if not lengths.sum():
            continue
        gather = np.repeat(start[at] - np.concatenate(([0], np.cumsum(lengths)[:-1])), lengths) + np.arange(lengths.sum())
        shared = np.bincount(owner[gather], minlength=len(b))
        for y in nodes_b[100 * shared >= percent * (len(own) + sizes - shared)].tolist():
            p, q = find(x), find(y)
            if p != q:
                root[max(p, q)] = min(p, q)
                out.append((min(x, y), max(x, y)))
    return out


def _open(work: DataFrame, percent: int) -> DataFrame:
    """(a, b) links of tasks. `work`: key columns g, i, j; node, role (0 member, 1 query, 2 pivot), shingles."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        sets = [np.frombuffer(x, np.uint64) for x in pdf.shingles]
        nodes, role = pdf.node.to_numpy(np.int64), pdf.role.to_numpy()
        members = np.flatnonzero(role != 1)
        queries = np.flatnonzero(role == 1)
        pick = lambda at: [sets[i] for i in at]
        found = _forest(pick(queries), pick(members), nodes[queries], nodes[members], percent) if len(queries) else _forest(pick(members), pick(members), nodes[members], nodes[members], percent)
        if len(pdf) > SLICE_ROWS:
            del sets
            rest()
        return pd.DataFrame(found, columns=["a", "b"], dtype="int64")

    return work.groupBy("g", "i", "j").applyInPandas(run, "a long, b long")


def _shared(shown: DataFrame) -> DataFrame:
    """Shown shingles that more than one node shows, with the smallest of these nodes as hub."""
    shared = stage(shown.groupBy("token").agg(F.min("node").alias("hub"), F.max("node").alias("top")).where("hub <> top").select("token", "hub"), "shared")
    return stage(shown.join(shared, "token").dropDuplicates(["token", "node"]), "shown")


def _level(rows: DataFrame, percent: int, slack: float, heavy: int, last: bool) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Groups (node, g), the groups that a node has to open besides its own (node, g), and the hot nodes left over (node)."""
    least = need(F.col("n"), percent, slack)
    hubs = rows.where("hub <> node").groupBy("node", "n", "hub").agg(F.count(F.lit(1)).alias("k")).where(F.col("k") >= (least / LOOSE if last else least))
    group = components(hubs.select(F.col("node").alias("a"), F.col("hub").alias("b"))).withColumnRenamed("label", "g")
    grouped = stage(rows.select("token", "node", "n").join(small_side(group, group.count()), "node", "left").withColumn("g", F.coalesce("g", "node")), "grouped")

    matrix = grouped.groupBy("token", "g").agg(F.count(F.lit(1)).alias("rows"))
    breadth = stage(matrix.groupBy("token").agg(F.count(F.lit(1)).alias("groups")).where("groups > 1").select("token", "groups", (F.col("groups") > heavy).alias("wide")), "breadth")
    crossing = stage(grouped.join(breadth, "token"), "crossing")
    # a node of whose shown shingles fewer than `need` are in any other group has no partner outside its own
    weight = crossing.groupBy("node", "n").agg(F.count(F.lit(1)).alias("met"), F.count_if("wide").alias("heavies")).where(F.col("met") >= least)
    weight = stage(weight.select("node", "met", "heavies", (F.col("heavies") >= least).alias("hot")), "weight")
    marked = stage(crossing.join(small_side(weight, weight.count()), "node").where("not wide or hot" if last else "not wide"), "marked")
    union = marked.groupBy("token", "g").agg(F.min("n").alias("small"), F.max("n").alias("large")).withColumnRenamed("g", "target")
    fits = (F.col("n") * 100 >= F.col("small") * percent) & (F.col("large") * 100 >= F.col("n") * percent)
    light_ones = marked.where("not wide and not hot").withColumn("enough", least - F.col("heavies"))
    asking = light_ones.select("token", "node", "n", "g", "enough")
    if last:
        # a partner lacks at most n - need shingles; those in no other group are among them and need no look-up
        spare = F.greatest(F.lit(1), F.ceil((F.col("n") - least) * SPARE))
        rarest = F.row_number().over(Window.partitionBy("node").orderBy("groups", "token"))
        rare = marked.where("hot").withColumn("rank", rarest).where(F.col("rank") <= F.col("met") - least + spare)
        asking = asking.unionByName(rare.withColumn("enough", spare).select("token", "node", "n", "g", "enough"))
    bound = asking.join(union, "token").where((F.col("g") != F.col("target")) & fits).groupBy("node", "target", "enough").agg(F.count(F.lit(1)).alias("k"))
    crosses = stage(bound.where("k >= enough").select("node", F.col("target").alias("g")), "crosses")

    members = grouped.select("node", "g").distinct()
    sizes = members.groupBy("g").agg(F.count(F.lit(1)).alias("size"))
    opened = crosses.select("g").distinct().withColumn("opened", F.lit(True))
    members = stage(members.join(sizes, "g").join(opened, "g", "left").where("size > 1 or opened"), "members")
    return members, crosses, weight.where("hot").select("node")


def _links(members: DataFrame, crosses: DataFrame, sets: DataFrame, percent: int, block: int, pivots: int) -> DataFrame:
    """(a, b): a spanning forest of the links inside groups and between nodes and the groups they open."""
    spread = F.ceil(F.col("size") / block).cast("int")
    placed = members.withColumn("i", F.pmod(F.xxhash64("node"), spread.cast("long")).cast("int"))
    # inside: blocks of bounded size, which all meet the group's pivots
    inner = placed.where("size > 1").select("g", "i", F.lit(0).alias("j"), "node", F.lit(0).alias("role"))
    large = members.where(F.col("size") > block)
    oversize = not large.isEmpty()
    if oversize:
        picked = large.groupBy("g", "size").agg(F.expr(f"slice(array_sort(collect_set(case when pmod(xxhash64(node, 1), size) < {4 * pivots} then node end)), 1, {pivots})").alias("first"))
        common = picked.select("g", F.explode("first").alias("node"), spread.alias("blocks")).select("g", F.explode(F.expr("sequence(0, blocks - 1)")).alias("i"), F.lit(0).alias("j"), "node", F.lit(2).alias("role"))
        inner = inner.unionByName(common).dropDuplicates(["g", "i", "node"])
    within = stage(_open(inner.join(sets, "node"), percent), "within")

    # across: nodes that qualify for another group, and in oversize groups what lies outside the largest component
    if oversize:
        labels = components(within)
        parts = large.select("node", "g").join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
        mass = parts.groupBy("g", "label").agg(F.count(F.lit(1)).alias("m"))
        main = mass.groupBy("g").agg(F.max(F.struct("m", "label")).alias("best")).select("g", F.col("best.label").alias("main"))
        crosses = stage(crosses.union(parts.join(main, "g").where("label <> main").select("node", "g")), "crosses")
    asking = crosses.groupBy("g").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("parts"))
    room = stage(asking.join(placed.select("g", spread.alias("blocks")).distinct(), "g"), "room")
    ask = crosses.join(room, "g").withColumn("j", F.pmod(F.xxhash64("node"), F.col("parts").cast("long")).cast("int"))
    ask = ask.select("g", F.explode(F.expr("sequence(0, blocks - 1)")).alias("i"), "j", "node", F.lit(1).alias("role"))
    told = placed.join(room, "g").select("g", "i", F.explode(F.expr("sequence(0, parts - 1)")).alias("j"), "node", F.lit(0).alias("role"))
    return within.unionByName(_open(ask.unionByName(told).join(sets, "node"), percent))


def _whole(sets: DataFrame) -> DataFrame:
    """(token, node, n) of whole sets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sizes = np.array([len(x) // 8 for x in b.column(1).to_pylist()], np.int64)
            tokens = np.frombuffer(b"".join(b.column(1).to_pylist()), np.int64)
            owner = np.repeat(np.arange(len(sizes)), sizes)
            yield pa.RecordBatch.from_arrays([pa.array(tokens), b.column(0).take(pa.array(owner)), pa.array(sizes[owner].astype(np.int32))], names=["token", "node", "n"])

    return sets.mapInArrow(light(run), "token long, node long, n int")


def linked_nodes(texts: DataFrame, nodes: DataFrame, words: int, percent: int, heavy: int = HEAVY, block: int = BLOCK, pivots: int = PIVOTS, renamed: dict[tuple[int, int], int] | None = None) -> DataFrame:
    """(a, b): links that connect all nodes as all links would. `nodes` has id, n, node of every row; `renamed` as _renamed gives it."""
    renamed = renamed or {}

    def fetch(wanted: DataFrame) -> DataFrame:
        reps = stage(nodes.groupBy("node").agg(F.min("id").alias("id")).join(wanted, "node"), "reps")
        return stage(_fetched(texts, reps.where("id is not null"), reps.where("id is null").select("node"), words, renamed), "sets")

    members, crosses, hot = _level(_shared(_shown(texts, words, percent, renamed)), percent, SLACK, heavy, last=False)
    wanted = stage(members.select("node").union(crosses.select("node")).distinct(), "wanted")
    links = _links(members, crosses, fetch(wanted), percent, block, pivots)
    hot = stage(hot, "hot")
    if not hot.isEmpty():
        sets = fetch(hot)
        members, crosses, _ = _level(_shared(_whole(sets)), percent, 1.0, heavy, last=True)
        links = links.unionByName(_links(members, crosses, sets, percent, block, pivots))
    return links


def _fetched(texts: DataFrame, reps: DataFrame, nulls: DataFrame, words: int, renamed: dict[tuple[int, int], int]) -> DataFrame:
    """(node, shingles) of the wanted nodes: their representatives' texts are shingled again and checked against the node."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            wanted = b.column(2).to_pylist()
            for a, hashes, offsets in _sets(b, 1, words):
                node = _own_keys(hashes, offsets, renamed)
                good = [k for k in range(len(node)) if wanted[a + k] is None or wanted[a + k] == node[k]]
                yield pa.RecordBatch.from_arrays([pa.array(node[good]), pa.array([hashes[offsets[k] : offsets[k + 1]].tobytes() for k in good], pa.binary())], names=["node", "shingles"])

    rows = texts.join(small_side(reps.withColumnRenamed("node", "want"), reps.count()), "id").select("id", "text", "want")
    own = rows.mapInArrow(light(run), "node long, shingles binary")
    if not nulls.isEmpty():
        loose = texts.where("id is null").select("id", "text", F.lit(None).cast("long").alias("want")).mapInArrow(light(run), "node long, shingles binary")
        own = own.unionByName(loose.join(nulls, "node", "left_semi"))
    return own.dropDuplicates(["node"])


def similar(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, percent: int = PERCENT, heavy: int = HEAVY, block: int = BLOCK, pivots: int = PIVOTS) -> DataFrame:
    """One row per document: id, n_shingles, node (its class of equal sets), component_id, text_hash, first_hash (the component's smallest)."""
    text = F.col(text_col)
    texts = docs.select(F.col(id_col).alias("id"), text.alias("text"), F.xxhash64(text).alias("th"))
    nodes = stage(_nodes(texts, words), "nodes")
    if renamed := _renamed(nodes):
        changed = docs.sparkSession.createDataFrame([(*k, v) for k, v in renamed.items()], "node long, check long, own long")
        nodes = stage(nodes.join(F.broadcast(changed), ["node", "check"], "left").withColumn("node", F.coalesce("own", "node")).drop("own"), "nodes")  # at most CLASHES rows
    classes = stage(nodes.where("n > 0").groupBy("node").agg(F.min("id").alias("least"), F.min("th").alias("first")), "classes")
    labels = components(linked_nodes(texts, nodes, words, percent, heavy, block, pivots, renamed))
    labelled = stage(labels.join(classes, "node"), "labelled")
    lowest = labelled.groupBy("label").agg(F.min("least").alias("lowest"), F.min("first").alias("lowest_first"))
    found = labelled.join(lowest, "label").select("node", "lowest", "lowest_first")
    named = classes.join(found, "node", "left").select("node", F.coalesce("lowest", "least").alias("component_id"), F.coalesce("lowest_first", "first").alias("first"))
    out = nodes.alias("d").join(named.alias("c"), (F.col("d.node") == F.col("c.node")) & (F.col("d.n") > 0), "left")
    own = F.when(F.col("n") > 0, F.col("c.component_id")).otherwise(F.col("id"))
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.col("d.node").alias("node"), own.alias("component_id"), F.col("d.th").alias("text_hash"), F.col("c.first").alias("first_hash"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5, percent: int = 80) -> DataFrame:
    """The documents without all but the smallest id of each component; all columns kept.

    Rows are judged by id and text, so a row is not lost for another one with its id. Of a component of null ids alone,
    the rows of the text with the smallest hash stay.
    """
    found = similar(docs, id_col, text_col, words, percent)
    first = F.col(id_col).eqNullSafe(F.col("component_id")) & (F.col(id_col).isNotNull() | (F.col("text_hash") == F.col("first_hash")))
    gone = stage(found.where((F.col("n_shingles") > 0) & ~first).select(F.col(id_col).alias("__gone"), F.col("text_hash").alias("__hash")).distinct(), "gone")
    match = docs[id_col].eqNullSafe(gone["__gone"]) & (F.xxhash64(docs[text_col]) == gone["__hash"])
    return docs.join(small_side(gone, gone.count()), match, "left_anti")
