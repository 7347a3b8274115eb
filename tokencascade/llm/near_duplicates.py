"""Near-duplicate documents by a chosen-path set-similarity join over minwise tokens.

1. Each text becomes its set of hashed word shingles; equal sets are one class, represented by its smallest doc_id.
2. Independent trees: at every node of a tree the hash of the node picks one or two coordinates of the minwise sketch,
   and a document goes on to the child that its minwise token there names. Two documents of similarity s share a child
   with probability s for each coordinate picked; with 1/threshold picks a node the expected number of shared children
   is 1 at the threshold, so close pairs survive many levels while others die out. The choice depends on the node alone,
   so documents walk the trees without meeting. Depth grows with the logarithm of the number of rows, and
   the number of trees follows from the survival probability and the wanted recall.
3. Leaves of up to ``chunk`` documents are small nodes, to be compared exhaustively. So that each text is fetched once
   and not once a node, nodes that share documents are put together (by ties of each document to the node's smallest
   one, and components of these ties), and each such group is compared exhaustively on its full sets.
4. A group larger than ``chunk`` is crowded: mostly copies of one text, which branching would never part. It is dealt into
   chunks by hash, and every chunk also gets the HUBS documents that come first by hash. Within a chunk, hubs included, all
   are compared; a document linked to a hub need not be compared with others linked to the same one, for they are in
   one component already. What is not linked to the hub that most are linked to is then compared with all of the group,
   block against chunk. So the work grows with the group, and only what is left over costs more, and no pair is left out.
5. Only a spanning forest of the confirmed links is kept; components are those of the forest.

Defined results: null and empty texts have the empty set (n_shingles 0) and link with nothing; a text shorter than a
shingle is one shingle, its whole word sequence; rows that share a doc_id are one node, each with its own n_shingles;
rows with null doc_id come back with null component_id, kept; an empty table gives an empty result. The trees
draw on one sketch, so their number is chosen by the recall averaged over how many coordinates of the sketch a pair
agrees in: at least ``recall`` for a pair exactly at the threshold, rising quickly above it.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components
from .storage import materialize, release

COORDINATES = 128
HUBS = 8
_U = np.uint64
_MULTIPLIERS = np.random.default_rng(20_177).integers(1, 2**63, COORDINATES, dtype=np.uint64) | _U(1)
_words: dict[bytes, int] = {}


def _mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambler of 64-bit values (two multiply and shift rounds)."""
    x = (x ^ (x >> _U(32))) * _U(0xD6E8FEB86659FD93)
    x = (x ^ (x >> _U(32))) * _U(0xD6E8FEB86659FD93)
    return x ^ (x >> _U(32))


def word_hashes(words: list[bytes]) -> np.ndarray:
    """64-bit hashes of words, remembered across texts up to a fixed number of distinct words."""
    if len(_words) > 500_000:
        _words.clear()
    for w in words:
        if w not in _words:
            _words[w] = xxhash.xxh3_64_intdigest(w)
    return np.fromiter(map(_words.__getitem__, words), np.uint64, len(words))


def shingles(text: str | None, size: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the text's word shingles; words are runs without ASCII white space, A-Z lowered."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    h = word_hashes(words)
    width = min(size, len(h))
    out = np.full(len(h) - width + 1, width, np.uint64)
    for i in range(width):
        out = _mix(out * _U(0x9E3779B97F4A7C15) + h[i : len(h) - width + 1 + i])
    return np.unique(out)


def sketches(sets: list[np.ndarray]) -> np.ndarray:
    """Minwise token of each set under each coordinate's hash; sets must not be empty."""
    every = np.concatenate(sets)
    starts = np.cumsum([0, *map(len, sets[:-1])])
    out = np.empty((len(sets), COORDINATES), np.uint64)
    for j, a in enumerate(_MULTIPLIERS):
        out[:, j] = np.minimum.reduceat(every * a, starts)
    return out


def leaves(sketch: np.ndarray, trees: int, depth: int, branching: float) -> tuple[np.ndarray, np.ndarray]:
    """(document index, leaf key) of every path of every document, over all trees."""
    n = len(sketch)
    where = np.tile(np.arange(n), trees)
    key = np.repeat(_mix(np.arange(1, trees + 1, dtype=np.uint64) * _U(0x632BE59BD9B4E019)), n)
    for _ in range(depth):
        r = _mix(key + _U(0xA0761D6478BD642F))
        first = (r % _U(COORDINATES)).astype(np.int64)
        second = ((r >> _U(20)) % _U(COORDINATES)).astype(np.int64)
        two = ((r >> _U(40)) % _U(1000)) < _U(round((branching - 1) * 1000))
        where, coordinate, key = np.concatenate([where, where[two]]), np.concatenate([first, second[two]]), np.concatenate([key, key[two]])
        key = _mix(_mix(key + coordinate.astype(np.uint64)) + sketch[where, coordinate])
    return where, key


def survival(depth: int, similarity: float, branching: float) -> float:
    """Probability that a pair of this similarity still shares a node after ``depth`` levels of one tree."""
    p = 1.0
    for _ in range(depth):
        one = similarity * p
        p = (2 - branching) * one + (branching - 1) * (1 - (1 - one) ** 2)
    return p


def average_recall(trees: int, depth: int, similarity: float, branching: float) -> float:
    """Probability that a pair shares a leaf in some tree, over the binomial spread of its agreeing coordinates."""
    return sum(
        math.comb(COORDINATES, m) * similarity**m * (1 - similarity) ** (COORDINATES - m) * (1 - (1 - survival(depth, m / COORDINATES, branching)) ** trees)
        for m in range(COORDINATES + 1)
    )


def plan(rows: int, threshold: float, recall: float) -> tuple[int, int, float]:
    """(depth, trees, branching) for a table of so many rows."""
    branching = min(2.0, 1 / threshold)
    depth = max(6, math.ceil(math.log2(max(rows, 2)) / 3))
    return depth, next(t for t in range(1, 1000) if average_recall(t, depth, threshold, branching) >= recall), branching


def _sketch_batches(size: int, trees: int, depth: int, branching: float):
    schema = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("fp", pa.binary()), ("leaves", pa.list_(pa.int64()))])

    def some(ids: list, sets: list[np.ndarray]) -> pa.RecordBatch:
        full = [i for i, s in enumerate(sets) if len(s)]
        keys: list = [[] for _ in sets]
        if full:
            where, key = leaves(sketches([sets[i] for i in full]), trees, depth, branching)
            order = np.argsort(where, kind="stable")
            for i, k in zip(full, np.split(key[order].view(np.int64), np.cumsum(np.bincount(where, minlength=len(full)))[:-1]), strict=True):
                keys[i] = np.unique(k)
        prints = [xxhash.xxh3_128_digest(s.tobytes()) if len(s) else None for s in sets]
        return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(list(map(len, sets)), pa.int64()), pa.array(prints, pa.binary()), pa.array(keys, pa.list_(pa.int64()))], schema=schema)

    def run(batches):
        for batch in batches:
            ids, sets, n = [], [], 0
            for i, text in zip(batch.column(0), batch.column(1), strict=True):
                ids.append(i.as_py())
                sets.append(shingles(text.as_py(), size))
                n += len(sets[-1])
                if n > 400_000 or len(ids) >= 1000:
                    yield some(ids, sets)
                    ids, sets, n = [], [], 0
            if ids:
                yield some(ids, sets)

    return run


def linked(sets: list[np.ndarray], percent: int) -> list[int]:
    """Root of each set in a spanning forest of the pairs with 100 * intersection >= percent * union; empty sets link
    with nothing. Exact: intersections are counted over the posting lists of all shared shingles."""
    root = list(range(len(sets)))

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    lengths = np.array([len(s) for s in sets], np.int64)
    if len(sets) < 2 or not lengths.any():
        return root
    owner = np.repeat(np.arange(len(sets)), lengths)
    _, token = np.unique(np.concatenate(sets), return_inverse=True)
    order = np.argsort(token, kind="stable")
    posting, size = owner[order], np.bincount(token)
    first = np.cumsum(size) - size
    ends = np.cumsum(lengths)
    for i in range(1, len(sets)):
        mine = token[ends[i] - lengths[i] : ends[i]]
        mine = mine[size[mine] > 1]
        if not len(mine):
            continue
        counts = size[mine]
        spots = np.repeat(first[mine] - np.cumsum(counts) + counts, counts) + np.arange(counts.sum())
        shared = np.bincount(posting[spots], minlength=len(sets))[:i]
        for j in np.flatnonzero((shared > 0) & (100 * shared >= percent * (lengths[:i] + lengths[i] - shared))):
            a, b = find(i), find(int(j))
            if a != b:
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(sets))]


def _compare(size: int, percent: int):
    import pandas as pd

    def run(group: pd.DataFrame) -> pd.DataFrame:
        """Links (kind 0) of a forest and, where the group has hubs, the hub (or -1) that each other row is linked to (kind 1)."""
        group = group.sort_values(["hub", "doc_id"], ascending=[False, True], kind="stable")
        sets = [shingles(t, size) for t in group["text"]]
        ids, hubs, component = group["doc_id"].tolist(), int(group["hub"].sum()), int(group["component"].iloc[0])
        roots = linked(sets, percent)
        out = [(0, component, ids[i], ids[r]) for i, r in enumerate(roots) if i != r]
        if hubs:
            out += [(1, component, ids[i], ids[r] if r < hubs else -1) for i, r in enumerate(roots) if i >= hubs]
        return pd.DataFrame(out, columns=["kind", "component", "a", "b"]).astype("int64")

    return run


def _links(docs: DataFrame, candidates: DataFrame, size: int, percent: int, chunk: int) -> DataFrame:
    """Links (a, b) that connect all of each candidate group (node, component) that are similar enough."""
    result = "kind long, component long, a long, b long"
    # hubs by independent hashes: the first by each, so that no group is sorted
    first = [F.min(F.struct(F.xxhash64("node", F.lit(h)), "node"))["node"].alias(f"h{h}") for h in range(HUBS)]
    sizes = candidates.groupBy("component").agg(F.count("*").alias("n"), *first)
    sizes = materialize(sizes.select("component", F.ceil(F.col("n") / chunk).cast("int").alias("k"), F.array_distinct(F.array(*[f"h{h}" for h in range(HUBS)])).alias("hubs")), "sizes")
    placed = candidates.join(sizes.select("component", "k"), "component").select(F.col("node").alias("doc_id"), "component", "k", F.pmod(F.xxhash64("node"), F.col("k")).cast("int").alias("c"))
    # the texts of candidates, once: what is compared later is read from here
    texts = materialize(docs.join(placed, "doc_id"), "texts")
    crowded = sizes.where("k > 1")
    hubs = crowded.select(F.explode("hubs").alias("doc_id"), "k").withColumn("c", F.explode(F.sequence(F.lit(0), F.col("k") - 1))).select("doc_id", F.col("c").alias("to"))
    own = texts.select("doc_id", "text", "component", "c", F.lit(False).alias("hub"))
    guests = texts.where("k > 1").join(hubs, "doc_id").select("doc_id", "text", "component", F.col("to").alias("c"), F.lit(True).alias("hub"))
    found = materialize(own.union(guests).groupBy("component", "c").applyInPandas(_compare(size, percent), result), "compared")
    links = found.where("kind = 0").select("a", "b")
    if not crowded.limit(1).count():
        return links
    settled = found.where("kind = 1").groupBy("component", "a").agg(F.max("b").alias("b"))
    tally = settled.where("b >= 0").groupBy("component", "b").agg(F.count("*").alias("n"))
    most = tally.groupBy("component").agg(F.max_by("b", F.struct("n", "b")).alias("most"))
    left = settled.join(most, "component", "left").where("most is null or b != most").select("component", F.col("a").alias("doc_id"))
    left = materialize(left, "left")
    if not left.limit(1).count():
        return links
    blocks = left.groupBy("component").agg(F.ceil(F.count("*") / chunk).cast("int").alias("m"))
    blocks = materialize(blocks.join(crowded.select("component", "k"), "component"), "blocks")
    some = left.join(blocks, "component").select("doc_id", "component", F.explode(F.sequence(F.lit(0), F.col("k") - 1)).alias("c"), F.pmod(F.xxhash64("doc_id", F.lit(1)), F.col("m")).cast("int").alias("o"))
    every = texts.select("doc_id", "component", "c").distinct().join(blocks.select("component", "m"), "component").select("doc_id", "component", "c", F.explode(F.sequence(F.lit(0), F.col("m") - 1)).alias("o"))
    pairs = some.union(every).distinct().withColumnsRenamed({"component": "of", "c": "at"})
    rest = texts.where("k > 1").select("doc_id", "text", "component").join(pairs, "doc_id").select("doc_id", "text", "component", F.col("at").alias("c"), "o", F.lit(False).alias("hub"))
    return links.union(rest.groupBy("component", "c", "o").applyInPandas(_compare(size, percent), result).where("kind = 0").select("a", "b"))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 5, percent: int = 80,
                    recall: float = 0.9985, chunk: int = 256) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) per input row."""
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    depth, trees, branching = plan(docs.count(), percent / 100, recall)
    sketched = materialize(docs.mapInArrow(_sketch_batches(size, trees, depth, branching), "doc_id long, n_shingles long, fp binary, leaves array<long>"), "sketches")
    alive = sketched.where("doc_id is not null and n_shingles > 0")
    classes = materialize(alive.groupBy("fp").agg(F.min("doc_id").alias("rep"), F.count("*").alias("n")).where("n > 1").select("fp", "rep"), "classes")
    rows = sketched.select("doc_id", "n_shingles", "fp").join(classes, "fp", "left")
    rows = materialize(rows.select("doc_id", "n_shingles", F.when(F.col("n_shingles") > 0, F.coalesce("rep", "doc_id")).alias("rep")), "rows")
    lone = alive.join(classes, "fp", "left").where("rep is null or rep = doc_id")
    paths = lone.select("doc_id", F.explode("leaves").alias("leaf"))
    shared = materialize(paths.groupBy("leaf").agg(F.min("doc_id").alias("m"), F.max("doc_id").alias("x")).where("m < x").select("leaf", "m"), "leaves")
    ties = paths.join(shared, "leaf").where("doc_id != m").select(F.col("doc_id").alias("a"), F.col("m").alias("b"))
    candidates = materialize(components(ties), "candidates")
    release(shared, sketched, classes)
    links = _links(docs, candidates, size, percent, chunk)
    twice = rows.where("rep is not null").groupBy("doc_id").agg(F.min("rep").alias("a"), F.max("rep").alias("b")).where("a < b").select("a", "b")
    final = materialize(components(links.union(twice)), "components")
    out = rows.join(final, F.col("rep") == F.col("node"), "left")
    out = out.select("doc_id", "n_shingles", F.coalesce("component", "rep", "doc_id").alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def keep_firsts(docs: DataFrame, **options) -> DataFrame:
    """The rows of ``docs`` (doc_id, text and any other columns) that are the smallest doc_id of their component, all
    columns as they are; of repeated rows of one doc_id every one stays."""
    gone = near_duplicates(docs, **options).where(~F.col("kept")).select(F.struct("doc_id").alias("gone")).distinct()
    rows = docs.select(F.struct(*[docs[f"`{c}`"] for c in docs.columns]).alias("row"))  # any names may stand in a row
    return rows.join(gone, F.col("row.doc_id") == F.col("gone.doc_id"), "left_anti").select("row.*")


def query(spark, sf_dir: str) -> DataFrame:
    """op2: every row of documents with its component, over two-word shingles."""
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"), size=2)


#: Links by comparing all pairs, components by recursive reachability: for small tables.
SQL = r"""
WITH RECURSIVE d AS MATERIALIZED (SELECT doc_id, string_split_regex(trim(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13), 'abcdefghijklmnopqrstuvwxyz     '), ' '), ' +') AS w FROM documents),
s AS MATERIALIZED (SELECT doc_id, CASE WHEN len(w) = 1 AND w[1] = '' THEN [] WHEN len(w) = 1 THEN [w[1]]
             ELSE list_distinct(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) END AS s FROM d),
p AS MATERIALIZED (SELECT doc_id, unnest(s) AS t FROM s),
n AS MATERIALIZED (SELECT doc_id, len(s)::BIGINT AS n_shingles FROM s),
c AS MATERIALIZED (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS i FROM p a JOIN p b ON a.t = b.t AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS MATERIALIZED (SELECT a, b FROM c JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * i >= 80 * (x.n_shingles + y.n_shingles - i)),
r(x, y) AS (SELECT doc_id, doc_id FROM n UNION SELECT r.x, l.b FROM r JOIN l ON r.y = l.a)
SELECT n.doc_id, n.n_shingles, m.component_id, n.doc_id = m.component_id AS kept
FROM n JOIN (SELECT x, min(y) AS component_id FROM r GROUP BY x) m ON m.x = n.doc_id
"""
