"""Near duplicates by a signature-coordinate inverted join.

1. One pass hashes every text to its set of word shingles and the set's MinHash signature. Equal sets are one node.
2. Every node is posted under each (coordinate, value) of its signature. Values are whole 64-bit hashes, so two nodes only
   share one if they share the shingle. Postings that only one node has are dropped; of the others a node keeps its
   prefix: the rarest, one more than those it has less MATCHES. Two nodes with MATCHES equal coordinates meet in a prefix.
3. Nodes that meet, at once or through others, are compared in the same tasks: a group's most popular nodes (those with
   the most frequent coordinates) first with all others of the group; what they link needs no more comparison with each
   other. The rest is compared with the whole group, in blocks of about BLOCK nodes of like size, so that no task holds a
   group. A task posts its nodes under their coordinate values once more and counts collisions: the shortest lists of a
   node, its prefix there, are merged; what they name is looked up in the longer lists, which are skipped through; nodes
   of the same tree and of unlike size are skipped too. Pairs with MATCHES collisions are confirmed on their full sets of
   64-bit shingle hashes. A task returns the links that join its nodes.
4. Connected components of the links, in the shared folder.

A pair with a similarity of 0.75 has under 24 of 64 equal coordinates with a probability of about 5e-11.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from tallykeep.llm import common
from tallykeep.llm.graph import components

common.ship(__name__)

WIDTH, PERCENT = 5, 75
COORDINATES, MATCHES = 64, 24
HUBS, BLOCK = 4, 256
#: Rows of documents for a file of numbers, and for one of signatures; bytes of sets for a file.
FILE_ROWS, TEXT_ROWS, FILE_BYTES = 250_000, 20_000, 48 << 20


def hashed(texts: list[bytes | None], width: int) -> list[np.ndarray]:
    """The set of shingles of each text, as sorted 64-bit hashes."""
    words, firsts, *_ = common.words_of(texts, True)
    grams = common.grams(words, width)
    out = []
    for a, b in zip(firsts, firsts[1:]):
        if b - a >= width:
            out.append(np.unique(grams[a : b - width + 1]))
        elif b > a:
            out.append(common.grams(words[a:b], int(b - a)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def signatures(sets: list[np.ndarray]) -> np.ndarray:
    """Minima of COORDINATES hash functions, a row for each set that isn't empty; others are 0. The functions lose nothing, so equal minima are of one shingle."""
    out = np.zeros((len(sets), COORDINATES), np.uint64)
    sizes = np.fromiter(map(len, sets), np.int64, len(sets))
    some = np.flatnonzero(sizes)
    if len(some):
        every = np.concatenate([sets[i] for i in some])
        at = np.cumsum(sizes[some]) - sizes[some]
        for k, (mult, add) in enumerate(zip(*coefficients())):
            out[some, k] = np.minimum.reduceat(every * mult + add, at)
    return out


def coefficients() -> tuple[np.ndarray, np.ndarray]:
    seeds = common.mixed(np.arange(1, 2 * COORDINATES + 1, dtype=np.uint64))
    return seeds[:COORDINATES] | np.uint64(1), seeds[COORDINATES:]


def node_of(shingles: np.ndarray) -> int:
    """A 64-bit name of a set."""
    return int(common.mixed(np.array([common.mixed(shingles).sum(dtype=np.uint64) + np.uint64(len(shingles))], np.uint64)).view(np.int64)[0])


def sketching(width: int):
    def run(batches):
        common.task_of("near")
        for batch in batches:
            for a, texts in common.pieces(batch.column(1)):
                b = a + len(texts)
                sets = hashed(texts, width)
                sizes = [len(s) for s in sets]
                signs = signatures(sets)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(a, b - a), pa.array(sizes, pa.int64()), pa.array([node_of(s) if len(s) else None for s in sets], pa.int64()), pa.array([x.tobytes() if n else None for x, n in zip(signs, sizes)], pa.binary())],
                    ["doc_id", "n_shingles", "node", "signature"],
                )

    return run


def tokens(signs: np.ndarray) -> np.ndarray:
    """One number for each (coordinate, value)."""
    salts = common.mixed(np.arange(1, COORDINATES + 1, dtype=np.uint64) * common.BYTE_MULT)
    return common.mixed(signs ^ salts[None, :])


def posting(batches):
    """(token, node) for each coordinate of a signature."""
    for batch in batches:
        nodes = batch.column(0).to_numpy()
        signs = np.frombuffer(b"".join(batch.column(1).to_pylist()), np.uint64).reshape(len(nodes), COORDINATES)
        yield pa.RecordBatch.from_arrays([pa.array(tokens(signs).view(np.int64).ravel()), pa.array(np.repeat(nodes, COORDINATES))], ["token", "node"])


def resketching(width: int):
    """(node, size, shingles, signature) of texts that are their node's."""

    def run(batches):
        common.task_of("near")
        for batch in batches:
            nodes = batch.column(1).to_pylist()
            for a, texts in common.pieces(batch.column(0)):
                b = a + len(texts)
                sets = hashed(texts, width)
                signs = signatures(sets)
                own = [(n, len(s), s.tobytes(), x.tobytes()) for n, s, x in zip(nodes[a:b], sets, signs) if len(s) and node_of(s) == n]
                if own:
                    yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*own), (pa.int64(), pa.int64(), pa.binary(), pa.binary()))], ["node", "size", "shingles", "signature"])

    return run


def confirmed(left: list[tuple], right: list[tuple], percent: int, parent: dict[int, int]) -> list[tuple[int, int]]:
    """Links that join different trees of parent; left and right: (node, sorted shingles, signature)."""
    if not left or not right:
        return []

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    names = [r[0] for r in right]
    sizes, signs = np.array([len(r[1]) for r in right]), np.stack([r[2] for r in right])
    # posting lists: places of a token in the sorted tokens of the right side, owned by the nodes in owner
    posted = tokens(signs).ravel()
    order = np.argsort(posted, kind="stable")
    posted, owner = posted[order], order // COORDINATES
    asked = tokens(np.stack([x[2] for x in left]))
    begin, end = np.searchsorted(posted, asked, "left"), np.searchsorted(posted, asked, "right")
    out = []
    for (node, shingles, sign), first, last in zip(left, begin, end):
        lengths = last - first
        lists = np.flatnonzero(lengths)
        if len(lists) < MATCHES:
            continue
        # a node with MATCHES collisions is in one of the shortest lists, less MATCHES - 1 of them
        merged = lists[np.argsort(lengths[lists], kind="stable")][: len(lists) - MATCHES + 1]
        found = np.unique(np.concatenate([owner[first[k] : last[k]] for k in merged.tolist()]))
        n = len(shingles)
        found = found[100 * np.minimum(n, sizes[found]) >= percent * np.maximum(n, sizes[found])]
        own = root(node)
        found = np.array([i for i in found.tolist() if root(names[i]) != own], np.int64)
        counts = (signs[found] == sign).sum(1) if len(found) else found
        for i in found[counts >= MATCHES].tolist():
            if root(names[i]) == root(node):
                continue
            other = right[i][1]
            places = np.searchsorted(shingles, other)
            places[places == n] = 0
            common_size = int((shingles[places] == other).sum())
            if 100 * common_size >= percent * (n + len(other) - common_size):
                out.append((node, names[i]))
                parent[root(node)] = root(names[i])
    return out


def comparing(percent: int):
    """Rows sorted by task: (task, side, node, tree, shingles, signature); side 0 is compared with all, side 1 only with side 0."""

    def links(rows: list[tuple]) -> list[tuple[int, int]]:
        parent: dict[int, int] = {}
        items = {}
        for side, node, tree, shingles, sign in rows:
            parent.setdefault(tree, tree)
            if node != tree:
                parent[node] = tree
            items[(side, node)] = (node, np.frombuffer(shingles, np.uint64), np.frombuffer(sign, np.uint64))
        left = [x for (side, _), x in sorted(items.items(), key=lambda k: k[0]) if side == 0]
        right = [x for (side, node), x in items.items() if side == 1 and (0, node) not in items]
        # the left side with itself, one half of the pairs at a time as trees grow
        return confirmed(left, left, percent, parent) + confirmed(left, right, percent, parent)

    def run(batches):
        common.task_of("near")
        task, held = None, []
        for batch in batches:
            found = []
            columns = [c.to_pylist() for c in batch.columns]
            for key, *row in zip(*columns):
                if key != task:
                    found += links(held)
                    task, held = key, []
                held.append(tuple(row))
            if found:
                yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in found], pa.int64()), pa.array([x for _, x in found], pa.int64())], ["u", "v"])
        if held and (found := links(held)):
            yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in found], pa.int64()), pa.array([x for _, x in found], pa.int64())], ["u", "v"])

    return run


def files_of(rows: int) -> int:
    """Files for a table of a few numbers for each of these rows, or for some tens of each."""
    return 8 + rows // FILE_ROWS


def compared(tasks: DataFrame, sets: DataFrame, percent: int, tag: str, files: int) -> DataFrame:
    """Links (u, v) found by the tasks (task, side, node, tree)."""
    rows = tasks.join(sets, "node").select("task", "side", "node", "tree", "shingles", "signature")
    found = rows.repartition("task").sortWithinPartitions("task").mapInArrow(common.tidy(comparing(percent)), "u bigint, v bigint")
    return common.cut(found, tag, files)


def near_links(sketches: DataFrame, docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """Links (u, v) between nodes, enough of them to join all that is linked."""
    about = sketches.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum("n_shingles"), F.lit(0)).alias("shingles")).first()
    # files for tables of numbers, and for those of sets and the tasks that read them
    narrow, wide = files_of(about["n"]), 8 + about["shingles"] * 8 // FILE_BYTES
    reps = sketches.filter("node IS NOT NULL").groupBy("node").agg(F.min("doc_id").alias("first_doc"), F.first("signature").alias("signature"))
    posted = reps.select("node", "signature").mapInArrow(common.tidy(posting), "token bigint, node bigint")
    often = posted.groupBy("token").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
    shared = posted.join(often, "token")
    own = shared.groupBy("node").agg(F.array_sort(F.collect_list(F.struct("n", "token"))).alias("tokens"), F.sum(F.log2("n")).alias("popular"))
    prefix = own.filter(F.size("tokens") >= MATCHES).select("node", "popular", F.explode(F.slice("tokens", 1, F.size("tokens") - MATCHES + 1)).alias("t"))
    postings = common.cut(prefix.select("node", "popular", F.col("t.token").alias("token")), "near-postings", wide)
    common.freed(docs.sparkSession)

    hub = postings.groupBy("token").agg(F.min("node").alias("hub"), F.count(F.lit(1)).alias("n")).filter("n > 1")
    groups = components(postings.join(hub, "token").select(F.col("node").alias("u"), F.col("hub").alias("v")), "near-groups", narrow)
    popular = postings.groupBy("node").agg(F.first("popular").alias("popular"))
    members = common.cut(groups.withColumnRenamed("label", "grp").join(popular, "node"), "near-members", narrow)

    wanted = members.join(reps.select("node", "first_doc"), "node").select("node", "first_doc")
    texts = docs.join(wanted, docs["doc_id"].eqNullSafe(wanted["first_doc"])).select("text", "node")
    sets = common.cut(texts.mapInArrow(common.tidy(resketching(width)), "node bigint, size bigint, shingles binary, signature binary").dropDuplicates(["node"]), "near-sets", wide)
    common.freed(docs.sparkSession)
    # classes of size of which only neighbours can hold similar sets
    size_class = F.floor(F.log(F.col("size").cast("double")) / F.log(F.lit(100.0 / percent)))
    members = common.cut(members.join(sets.select("node", size_class.alias("class")), "node"), "near-members", narrow)

    # first the most popular nodes of each group with all others
    counts = members.groupBy("grp").agg(F.count(F.lit(1)).alias("n"))
    hubs = members.withColumn("rank", F.row_number().over(Window.partitionBy("grp").orderBy(F.desc("popular"), "node"))).filter(F.col("rank") <= HUBS)
    blocks = members.join(counts, "grp").withColumn("block", F.pmod(F.xxhash64("node"), F.ceil(F.col("n") / BLOCK)))
    fewer = counts.select("grp", F.explode(F.sequence(F.lit(0), F.ceil(F.col("n") / BLOCK) - 1)).alias("block"))
    task = F.xxhash64("grp", "block").alias("task")
    first = hubs.join(fewer, "grp").select(task, F.lit(0).alias("side"), "node", F.col("node").alias("tree")).unionByName(blocks.select(task, F.lit(1).alias("side"), "node", F.col("node").alias("tree")))
    links = compared(first, sets, percent, "near-hub-links", wide)

    # then what isn't in the largest tree of its group, with all of the group of like size
    trees = components(links, "near-trees", narrow)
    common.freed(docs.sparkSession)
    placed = common.cut(members.join(trees, "node", "left").withColumn("tree", F.coalesce("label", "node")).drop("label"), "near-placed", narrow)
    largest = placed.groupBy("grp", "tree").agg(F.count(F.lit(1)).alias("n")).groupBy("grp").agg(F.max_by("tree", F.struct("n", "tree")).alias("main"))
    placed = placed.join(largest, "grp").withColumn("side", (F.col("tree") == F.col("main")).cast("int"))
    sized = placed.groupBy("grp", "side", "class").agg(F.count(F.lit(1)).alias("n")).withColumn("blocks", F.ceil(F.col("n") / BLOCK))
    spread = common.cut(sized.select("grp", "side", "class", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block")), "near-blocks", narrow)
    a = spread.filter("side = 0").select("grp", F.col("class").alias("class_a"), F.col("block").alias("block_a"))
    b = spread.select("grp", F.col("side").alias("side_b"), F.col("class").alias("class_b"), F.col("block").alias("block_b"))
    later = (F.col("side_b") == 1) | (F.col("class_b") > F.col("class_a")) | ((F.col("class_b") == F.col("class_a")) & (F.col("block_b") >= F.col("block_a")))
    # blocks of the rest with blocks of the group: as many as the rest, in blocks, times the group, in blocks
    pairs = common.cut(a.join(b, "grp").filter((F.abs(F.col("class_a") - F.col("class_b")) <= 1) & later).withColumn("task", F.xxhash64("grp", "class_a", "block_a", "side_b", "class_b", "block_b")), "near-pairs", narrow)
    where = placed.join(sized.select("grp", "side", "class", "blocks"), ["grp", "side", "class"]).withColumn("block", F.pmod(F.xxhash64("node"), "blocks"))
    where = common.cut(where.select("grp", "side", "class", "block", "node", "tree"), "near-where", narrow)
    lefts = pairs.select("task", "grp", F.lit(0).alias("side"), F.col("class_a").alias("class"), F.col("block_a").alias("block"))
    rights = pairs.select("task", "grp", F.col("side_b").alias("side"), F.col("class_b").alias("class"), F.col("block_b").alias("block"))
    keys = ["grp", "side", "class", "block"]
    rest = lefts.join(where, keys).select("task", F.lit(0).alias("side"), "node", "tree").unionByName(rights.join(where, keys).select("task", F.lit(1).alias("side"), "node", "tree"))
    return links.unionByName(compared(rest, sets, percent, "near-rest-links", wide))


def near_duplicates(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for each row.

    A set has the distinct shingles of width words, or all words as one if there are fewer; without words it is empty
    and linked with nothing. Sets are linked if percent of their union is common. component_id is the smallest id
    reachable; null ids count as larger than all others. kept: doc_id = component_id. Repeated rows are all kept or
    not; ids that stand for several texts don't link them.
    """
    kind = docs.schema[id_col].dataType.simpleString()
    docs = docs.select(docs[id_col].alias("doc_id"), docs[text_col].alias("text"))
    n = docs.count()
    sketches = common.cut(docs.mapInArrow(common.tidy(sketching(width)), f"doc_id {kind}, n_shingles bigint, node bigint, signature binary"), "near-sketches", 12 + n // TEXT_ROWS)
    files = files_of(n)
    labels = components(near_links(sketches, docs, width, percent), "near-components", files)
    firsts = sketches.filter("node IS NOT NULL").groupBy("node").agg(F.min("doc_id").alias("first_doc"))
    named = firsts.join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
    smallest = named.groupBy("label").agg(F.min("first_doc").alias("component_id"))
    of_node = common.cut(named.join(smallest, "label").select(F.col("node").alias("of"), "component_id"), "near-named", files)
    rows = sketches.select("doc_id", "n_shingles", "node").join(of_node, F.col("node") == F.col("of"), "left")
    component = F.when(F.col("node").isNull(), F.col("doc_id")).otherwise(F.col("component_id"))
    return rows.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(False)).alias("kept"))


def deduplicated(docs: DataFrame, id_col: str = "doc_id", **options) -> DataFrame:
    """The rows of docs that are kept; of repeated rows all, as they are one document. Rows without an id are kept."""
    marked = near_duplicates(docs, id_col=id_col, **options).filter("NOT kept AND doc_id IS NOT NULL").select(F.col("doc_id").alias("gone")).distinct()
    return common.without_ids(docs, marked, id_col)


LINKS_SQL = """
WITH RECURSIVE t AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
g AS (SELECT DISTINCT doc_id, array_to_string(w[i + 1:i + 5], ' ') AS s FROM (SELECT doc_id, w, UNNEST(range(greatest(len(w) - 4, 1))) AS i FROM t WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM g a JOIN g b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 75 * (x.n + y.n - c)),
e AS (SELECT a, b FROM l UNION SELECT b, a FROM l),
r AS (SELECT doc_id AS a, doc_id AS b FROM t UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a),
m AS (SELECT a AS doc_id, min(b) AS component_id FROM r GROUP BY a)
SELECT t.doc_id, coalesce(n.n, 0) AS n_shingles, component_id, t.doc_id = component_id AS kept FROM t LEFT JOIN n USING (doc_id) JOIN m USING (doc_id)
"""
