"""Jaccard join of documents on their sets of word n-grams.

The product of the incidence matrix (documents by n-grams) with its transpose, in blocks, where most of
the matrix never enters: an n-gram of one document adds nothing to any overlap, so blocks of n-grams are
scanned for those of two documents or more (shared_keys), and a document of whose n-grams fewer than the
threshold share is done. The rest are classes of equal sets, one row each.

A block is one n-gram and the rows that it enters: of a row, in order of rising document frequency, only as
many n-grams as a similar row can't miss all of. Groups of near copies would fill a block with all their
pairs, so the product is taken around pivots. The most central row of a block is its hub, and the pivot of a
row is the hub of most of its blocks, where the two are half alike. With B the set of a pivot, rows of its
group are B less some n-grams and plus others, and

    overlap(x, y) = |B| - r(x) - r(y) + common(x, y)

where r counts what is gone and common the differences, of both kinds, that x and y share: the product of the
difference matrix, which is sparse where the incidence matrix is full. Sizes alone settle most of it. Each
row is held against the one nearest to the pivot with common = 0, which links all that are near; a row that
stays open links only with rows of which it shares enough differences, and bounds from the sizes say for how
many of those there is no such row. Only for the rest, common is the product of tiles (rows of a group by its
differences), accumulated over blocks of differences in memory. A tile returns links that join all that any of
its links joins, at most one for each of its rows, so tables grow with the rows and not with the pairs; the cells
decided in memory are open rows by rows of their group.

Rows of different groups that meet in a block are not lost: the one visits the other's group, unless the
triangle inequality of the distance 1 - similarity rules out a link with all members. So every pair that
meets in some block is decided within a group, and components are exact.
No block, group or class gathers in one task: what is known of a hot one goes to its rows (join_facts).

Words are runs of bytes other than [\\x20\\x09-\\x0D], A-Z lower-cased. With fewer than n words the whole
sequence is one n-gram; without words, null or empty, the set is empty and links with nothing. N-grams are
compared by hashes of 64 bits in sizes and of 48 in overlaps, where both sides of a pair must meet.
Rows with equal ids count as one document in links and each get a row (where their texts differ, the smallest
set that shares n-grams stands for the id); rows of null id link with nothing and come back with null component; repeated texts
share a component; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, functions as F

from seriesmend.llm.common import byte_texts, id_and_text, join_facts, materialise, ragged, spread, table
from seriesmend.llm.components import components
from seriesmend.llm.shared_keys import shared_keys
from seriesmend.llm.shingles import shingle_hashes


#: About how many rows of a group, and differences of theirs, one side of a tile of the product holds.
TILE_ROWS, TILE_KEYS = 1024, 1 << 20


def _sets(n_words: int):
    def keys_of(texts: pa.Array):
        sets = [np.unique(x) for x in shingle_hashes(byte_texts(texts), n_words)]
        n = np.fromiter(map(len, sets), np.int64, len(sets))
        digests = b"".join(xxhash.xxh3_128_digest(x.tobytes()) for x in sets)
        marks = np.frombuffer(digests, np.int64).reshape(-1, 2)
        return np.concatenate([np.zeros(0, np.uint64), *sets]), n, {"n": n, "mark1": marks[:, 0], "mark2": marks[:, 1]}

    return keys_of


def _at_least(threshold: int, n):
    """The least overlap that a set of size n has with any similar set."""
    return -(-threshold * n // 100)


def _least_overlap(threshold: int, x, y):
    """What (100 + threshold) times the overlap of two similar sets of these sizes is at least."""
    return F.lit(threshold) * (x + y)


def _ranked(rows: DataFrame, threshold: int) -> DataFrame:
    """doc_id, n, shared, keys, enter: of each set the n-grams that another set has too, rarest first, and how many
    of the first enter the product. Sets with fewer such n-grams than a similar set must share are gone."""
    grams = rows.select("doc_id", "n", F.explode("keys").alias("key"))
    often = grams.groupBy("key").agg(F.count("*").alias("df")).where("df > 1")
    total = rows.agg(F.sum(F.size("keys"))).first()[0] or 0
    found = join_facts(grams, often, "key", "df", total).groupBy("doc_id", "n").agg(F.sort_array(F.collect_list(F.struct("df", "key"))).alias("ranked"))
    found = found.withColumn("shared", F.size("ranked").cast("long")).where(F.lit(100) * F.col("shared") >= F.lit(threshold) * F.col("n"))
    enter = F.col("shared") - F.ceil(F.lit(threshold) * F.col("n") / 100) + 1
    return found.select("doc_id", "n", "shared", F.col("ranked.key").alias("keys"), enter.cast("int").alias("enter"))


def _against(sets: DataFrame, pairs: DataFrame) -> DataFrame:
    """pairs (doc_id, q, ...) with n, n_q, h (n-grams of q), and the differences of doc_id's set from that of q:
    r, a (how many are gone, how many more), moved (both kinds; one is in q, the other is not)."""
    x = sets.select("doc_id", "n", F.col("keys").alias("own"))
    y = sets.select(F.col("doc_id").alias("q"), F.col("n").alias("n_q"), F.col("shared").alias("h"), F.col("keys").alias("base"))
    met = pairs.join(x, "doc_id").join(y, "q").withColumn("gone", F.array_except("base", "own")).withColumn("more", F.array_except("own", "base"))
    return met.withColumn("r", F.size("gone").cast("long")).withColumn("a", F.size("more").cast("long")).withColumn("moved", F.concat("gone", "more")).drop("own", "base", "gone", "more")


def _likeness():
    """Of a row of _against, with its pivot."""
    both = F.col("h") - F.col("r")
    return both / (F.col("n") + F.col("n_q") - both)


def common_counts(x: list[np.ndarray], y: list[np.ndarray]) -> np.ndarray:
    """How many keys each of x shares with each of y (each without repeats): the product of two incidence matrices,
    accumulated over blocks of columns, full ones by a matrix product and thin ones by their entries."""
    common = np.zeros((len(x), len(y)), np.int32)
    keys_x, keys_y = np.concatenate([np.zeros(0, np.int64), *x]), np.concatenate([np.zeros(0, np.int64), *y])
    row_x, row_y = np.repeat(np.arange(len(x)), [len(k) for k in x]), np.repeat(np.arange(len(y)), [len(k) for k in y])
    both = np.intersect1d(keys_x, keys_y)
    in_x, in_y = np.isin(keys_x, both), np.isin(keys_y, both)
    col_x, row_x = np.searchsorted(both, keys_x[in_x]), row_x[in_x]
    col_y, row_y = np.searchsorted(both, keys_y[in_y]), row_y[in_y]
    met = np.bincount(col_x, minlength=len(both)) * np.bincount(col_y, minlength=len(both))
    order = np.argsort(-met, kind="stable")  # fullest columns first
    place = np.empty(len(both), np.int64)
    place[order] = np.arange(len(both))
    full = int(np.count_nonzero(met * 64 >= common.size))
    col_x, col_y = place[col_x], place[col_y]
    by_x, by_y = np.argsort(col_x, kind="stable"), np.argsort(col_y, kind="stable")
    col_x, row_x, col_y, row_y = col_x[by_x], row_x[by_x], col_y[by_y], row_y[by_y]
    for first in range(0, full, 1024):
        last = min(first + 1024, full)
        sides = []
        for col, row, count in ((col_x, row_x, len(x)), (col_y, row_y, len(y))):
            at = slice(*np.searchsorted(col, (first, last)))
            side = np.zeros((count, last - first), np.float32)
            side[row[at], col[at] - first] = 1
            sides.append(side)
        common += (sides[0] @ sides[1].T).astype(np.int32)
    at = int(np.searchsorted(col_x, full))
    starts = np.searchsorted(col_y, col_x, "left")
    lengths = np.searchsorted(col_y, col_x, "right") - starts
    ends = np.cumsum(lengths)
    while at < len(col_x):
        stop = max(at + 1, int(np.searchsorted(ends, ends[at] + (1 << 22), "left")))
        cells = np.repeat(row_x[at:stop], lengths[at:stop]) * len(y) + row_y[ragged(starts[at:stop], lengths[at:stop])]
        np.add.at(common.reshape(-1), cells, 1)
        at = stop
    return common


def forest(linked: np.ndarray) -> tuple[list[int], list[int]]:
    """Cells of a matrix of links that join all that its links join: at most one for each row and column."""
    at_x, at_y, new_x, new_y = [], [], linked.any(axis=1), linked.any(axis=0)
    for start in np.flatnonzero(new_x).tolist():
        if not new_x[start]:
            continue
        new_x[start] = False
        queue = [(True, start)]
        while queue:
            is_x, i = queue.pop()
            fresh = np.flatnonzero(linked[i] & new_y if is_x else linked[:, i] & new_x)
            (new_y if is_x else new_x)[fresh] = False
            fresh = fresh.tolist()
            at_x += [i] * len(fresh) if is_x else fresh
            at_y += fresh if is_x else [i] * len(fresh)
            queue += [(not is_x, k) for k in fresh]
    return at_x, at_y


def _tile_links(unit: int):
    def links(tile: pa.Table) -> pa.Table:
        inner = tile["left"][0].as_py() == tile["right"][0].as_py()
        asks, seeks = tile["asks"].to_numpy(), tile["seeks"].fill_null(False).to_numpy()
        moved = tile["moved"].combine_chunks()
        moved = moved if isinstance(moved, pa.ListArray) else moved.chunk(0)
        offsets, keys = moved.offsets.to_numpy(), moved.values.to_numpy(zero_copy_only=False)
        cost, doc = tile["cost"].to_numpy(), tile["doc_id"].to_numpy()
        x, y = np.flatnonzero(seeks if inner else asks), np.flatnonzero(~asks)
        common = common_counts(*([keys[offsets[i] : offsets[i + 1]] for i in side] for side in (x, y)))
        # the whole matrix is decided here; only what joins its rows leaves
        linked = cost[x][:, None] + cost[y][None, :] <= tile["cap"][0].as_py() + unit * common.astype(np.int64)
        at_x, at_y = forest(linked & (doc[x][:, None] != doc[y][None, :]))
        return pa.Table.from_arrays([pa.array(doc[x][at_x], pa.int64()), pa.array(doc[y][at_y], pa.int64())], ["a", "b"])

    return links


def link_classes(rows: DataFrame, threshold: int) -> DataFrame:
    """rows: doc_id, n, keys of distinct sets. Returns id, label: those that link, and the smallest id of their component."""
    unit = 100 + threshold
    sets = materialise(_ranked(rows, threshold))
    blocks = sets.select("doc_id", "n", "shared", F.posexplode(F.slice("keys", 1, F.col("enter"))).alias("at", "key"))
    # left: shared n-grams of the row from this one on; two that meet here first overlap in no more
    blocks = materialise(blocks.select("doc_id", "n", "key", ((F.col("n") - F.col("shared")) / F.col("n")).alias("apart"), (F.col("shared") - F.col("at")).alias("left")))
    entered = blocks.count()

    # the pivot of a row: what is the most central row in most of its blocks, if that is half alike; else itself
    hubs = blocks.groupBy("key").agg(F.min(F.struct("apart", "doc_id")).alias("hub"), F.count("*").alias("rows")).where("rows > 1")
    met = join_facts(blocks.select("doc_id", "key"), hubs, "key", "rows", entered).groupBy("doc_id", F.col("hub.doc_id").alias("q")).agg(F.count("*").alias("blocks"))
    chosen = met.groupBy("doc_id").agg(F.max(F.struct("blocks", (-F.col("q")).alias("late"))).alias("best")).select("doc_id", (-F.col("best.late")).alias("q"))
    tried = _against(sets, chosen)
    near = _likeness() >= 0.5
    own = F.col("doc_id")
    members = materialise(
        tried.select(
            "doc_id", "n", F.when(near, F.col("q")).otherwise(own).alias("q"), F.when(near, F.col("n_q")).otherwise(F.col("n")).alias("n_q"),
            F.when(near, F.col("h")).otherwise(F.col("h") - F.col("r") + F.col("a")).alias("h"), F.when(near, F.col("r")).otherwise(F.lit(0)).alias("r"),
            F.when(near, F.col("a")).otherwise(F.lit(0)).alias("a"), F.when(near, F.col("moved")).otherwise(F.array().cast("array<long>")).alias("moved"),
        )
    )

    # a row that meets a member of another pivot's group visits that group
    placed = materialise(blocks.select("doc_id", "n", "key", "left").join(members.select("doc_id", "q"), "doc_id"))
    groups = placed.groupBy("key", "q").agg(F.min("n").alias("low"), F.max("n").alias("high"), F.max("left").alias("most"), F.count("*").alias("rows"))
    several = groups.groupBy("key").agg(F.count("*").alias("groups"), F.sum("rows").alias("rows")).where("groups > 1")
    salts = several.withColumn("salts", F.floor(F.col("rows") / max(1000, entered // 50_000)) + 1)  # a hot block is dealt over tasks
    hosts = groups.drop("rows").join(salts.select("key", "salts"), "key").select("key", F.col("q").alias("host"), "low", "high", "most", F.explode(F.sequence(F.lit(1).cast("long"), "salts")).alias("salt"))
    asking = join_facts(placed, salts, "key", "rows", entered).withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.col("salts")) + 1)
    possible = (F.col("q") != F.col("host")) & (F.lit(100) * F.col("high") >= F.lit(threshold) * F.col("n")) & (F.lit(100) * F.col("n") >= F.lit(threshold) * F.col("low")) & (F.lit(unit) * F.least("left", "most") >= _least_overlap(threshold, F.col("n"), F.col("low")))
    guests = asking.join(hosts, ["key", "salt"]).where(possible).select("doc_id", F.col("host").alias("q")).distinct()
    radius = members.groupBy("q").agg(F.max(1 - _likeness()).alias("radius"))
    guests = _against(sets, guests).join(radius, "q").where(1 - _likeness() <= F.col("radius") + (1 - threshold / 100) + 1e-9).drop("radius")
    here = ["doc_id", "q", "n", "h", "r", "a", "moved"]
    pivots = members.where("q != doc_id").groupBy("q").agg(F.first("n_q").alias("n"), F.first("h").alias("h"))
    pivots = pivots.select(F.col("q").alias("doc_id"), "q", "n", "h", F.lit(0).cast("long").alias("r"), F.lit(0).cast("long").alias("a"), F.array().cast("array<long>").alias("moved"))
    visits = members.select(here).unionByName(guests.select(here))
    visits = visits.unionByName(pivots.join(visits.select("doc_id", "q"), ["doc_id", "q"], "left_anti").select(here))
    # (100 + threshold) * overlap >= threshold * (n + n') is, of differences, cost + cost' <= cap + (100 + threshold) * common
    visits = materialise(visits.withColumn("cost", F.lit(unit) * F.col("r") + F.lit(threshold) * F.col("n")).withColumn("cap", F.lit(unit) * F.col("h")))

    centre = visits.groupBy("q").agg(F.min(F.struct("cost", "doc_id")).alias("z"), F.min("n").alias("n_least"), F.max("a").alias("a_most"), F.count("*").alias("rows"))
    at = join_facts(visits, centre, "q", "rows", visits.count()).where("doc_id != z.doc_id")
    settled = F.col("cost") + F.col("z.cost") <= F.col("cap")
    links = at.where(settled).select(F.col("doc_id").alias("a"), F.col("z.doc_id").alias("b"))
    short = F.greatest(F.ceil((F.col("cost") + F.col("z.cost") - F.col("cap")) / unit), F.ceil((F.col("cost") + F.lit(threshold) * F.col("h") - F.col("cap")) / 100))
    hope = F.lit(unit) * F.col("r") + F.lit(threshold) * (F.col("n") + F.col("n_least")) - F.col("cap") <= F.lit(unit) * F.least("a", "a_most")
    seekers = materialise(at.where(~settled & hope & (short <= F.col("r") + F.col("a"))).select("doc_id", "q"))
    held = visits.join(seekers.select("q").distinct(), "q", "left_semi").join(seekers.select("doc_id", "q", F.lit(True).alias("seeks")), ["doc_id", "q"], "left")
    sizes = held.groupBy("q").agg(F.greatest(F.count("*") / TILE_ROWS, F.sum(F.size("moved")) / TILE_KEYS).alias("tiles"), F.count("*").alias("rows"))
    sizes = sizes.select("q", F.ceil("tiles").cast("int").alias("tiles"), "rows").where("tiles > 0")
    held = join_facts(held, sizes, "q", "rows", entered).withColumn("own", F.pmod(F.xxhash64("doc_id"), F.col("tiles")).cast("int"))
    others = F.explode(F.sequence(F.lit(0), F.col("tiles") - 1))
    asked = held.select("q", others.alias("left"), F.col("own").alias("right"), F.lit(False).alias("asks"), "seeks", "doc_id", "cost", "cap", "moved")
    asks = held.where("seeks and tiles > 1").select("q", F.col("own").alias("left"), others.alias("right"), F.lit(True).alias("asks"), "seeks", "doc_id", "cost", "cap", "moved").where("left != right")
    more = asked.unionByName(asks).groupBy("q", "left", "right").applyInArrow(_tile_links(unit), "a long, b long")
    return components(links.unionByName(more)).select(F.col("doc_id").alias("id"), F.col("component_id").alias("label"))


def jaccard_components(docs: DataFrame, threshold: int = 80, n_words: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id, and class_id: the smallest id of the same set. threshold in hundredths."""
    docs = id_and_text(docs, id_col, text_col)

    def keep(columns, shared):
        return (shared >= _at_least(threshold, columns["n"])) & (columns["n"] > 0)

    rows = materialise(shared_keys(docs, _sets(n_words), spread(docs, 8 << 20), "n long, mark1 long, mark2 long", keep=keep))
    marks, known = ["n", "mark1", "mark2"], F.expr("n > 0 and doc_id is not null")
    classes = rows.where(known).groupBy(*marks).agg(F.min("doc_id").alias("class_id"), F.count("*").alias("copies"))
    firsts = rows.where("size(keys) > 0").join(classes.select(F.col("class_id").alias("doc_id")).distinct(), "doc_id", "left_semi")
    firsts = firsts.groupBy("doc_id").agg(F.min_by(F.struct("n", "keys"), F.struct(*marks)).alias("set")).select("doc_id", "set.n", "set.keys")
    labels = link_classes(firsts, threshold)
    classes = classes.join(labels.withColumnRenamed("id", "class_id"), "class_id", "left").withColumn("component_id", F.coalesce("label", "class_id")).drop("label")
    found = join_facts(rows.where(known).select("doc_id", *marks), materialise(classes), marks, "copies", rows.count())
    rest = rows.where(~known).select("doc_id", "n", F.col("doc_id").alias("component_id"), F.col("doc_id").alias("class_id"))
    return found.select("doc_id", "n", "component_id", "class_id").unionByName(rest).withColumnRenamed("n", "n_shingles")


def op4_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_components(table(spark, sf_dir, "documents")).select("doc_id", "n_shingles", "component_id")


SQL = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS w
  FROM documents),
grams AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' '))) END AS g
  FROM words),
rows_ AS (SELECT doc_id, unnest(g) AS s FROM grams),
sizes AS (SELECT doc_id, len(g) AS n FROM grams),
often AS (SELECT s FROM rows_ GROUP BY s HAVING count(*) > 1),
few AS (SELECT r.doc_id, r.s FROM rows_ r JOIN often USING (s)),
meet AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS k FROM few a JOIN few b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY 1, 2),
links AS (SELECT x, y FROM meet JOIN sizes p ON p.doc_id = x JOIN sizes q ON q.doc_id = y WHERE 100 * k >= 80 * (p.n + q.n - k)),
reach AS (SELECT doc_id AS x, doc_id AS y FROM sizes UNION SELECT r.x, l.y FROM reach r JOIN links l ON r.y = l.x)
SELECT doc_id, CAST(n AS BIGINT) AS n_shingles, CAST(low AS BIGINT) AS component_id
FROM sizes JOIN (SELECT x, min(y) AS low FROM reach GROUP BY x) m ON m.x = doc_id
"""
