"""Near-duplicates by min-max hashing, confirmed on full shingle sets.

Under each of PERMUTATIONS hash permutations a document keeps both its least and its greatest shingle, so a signature of
2 x PERMUTATIONS values costs half the hash evaluations. BANDS bands of ROWS values each, half of them over minima
and half over maxima, name buckets; two sets at the least linked similarity miss each other in all bands with a chance of
(1 - 0.75**ROWS)**BANDS, about 2e-5.

Documents with equal sets are folded into the one with the least id before banding. In a bucket every member is paired with
one centre only, the member whose buckets hold most (in a group of edited copies, one near the original); pairs are confirmed by exact set sizes, and components
formed. Members that are in different components even then are matched by their rarest shingles outside the centre, as far as their sizes and overlaps with it allow a
link (see `across`); no link a bucket shows is lost, while a large group of edited copies costs a
few pairs for each member instead of all its pairs.

Shingles are WIDTH consecutive words of the text with A-Z lowered, as 64-bit hashes; a shorter text is one shingle; sets are
distinct shingles of whole texts.

Edge cases: null and empty texts have an empty set and are linked with nothing; repeated rows of one id are one node; of several texts of one id the one with the least set key stands for the id, and a row
with another of them has the component of its own set if another id stands for that, else its own id; the pipeline stage keeps the row with the least text; a row with a null id
is linked with nothing and has a null component, its `kept` is true; an empty table gives an empty table; other columns are
not looked at.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ridsets.llm.components import components
from ridsets.llm.storage import written
from ridsets.llm.textops import Words, lowered, mix, slices, window_hashes

WIDTH, ROWS, BANDS = 5, 5, 40
PERMUTATIONS = ROWS * BANDS // 2
SHARE = 75  # per cent of the union that the intersection of linked sets has at least
SHINGLE_BASE = 0xE7037ED1A0B428DB
HOT_SETS, LEAST_COPIES = 100_000, 200
SIZE_STEP = 0.04  # size classes of partners, in steps of the natural logarithm


def shingle_sets(texts: pa.Array, width: int = WIDTH):
    """For each slice of rows: distinct sorted shingle hashes of the texts, and n + 1 bounds."""
    for at, to, buf, offsets in slices(texts):
        words = Words(lowered(buf), offsets)
        hashes = words.hashes()
        windows, bounds = window_hashes(hashes, words.first, width, SHINGLE_BASE)
        sets, sizes = [], [0]
        for d in range(to - at):
            n = words.first[d + 1] - words.first[d]
            if 0 < n < width:
                one = window_hashes(hashes[words.first[d] : words.first[d + 1]], np.array([0, n]), int(n), SHINGLE_BASE)[0] ^ np.uint64(n)
            else:
                one = np.unique(windows[bounds[d] : bounds[d + 1]])
            sets.append(one)
            sizes.append(len(one))
        yield np.concatenate(sets), np.cumsum(sizes)


def _constants(n: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    raw = mix(np.arange(2 * n, dtype=np.uint64) + np.uint64(seed << 20))
    return raw[:n] | np.uint64(1), raw[n:]


def signatures(hashes: np.ndarray, bounds: np.ndarray, permutations: int = PERMUTATIONS, seed: int = 1) -> tuple[np.ndarray, np.ndarray]:
    """Least and greatest permuted hash of each non-empty set: two tables of sets x permutations."""
    starts = bounds[:-1][np.diff(bounds) > 0]
    factors, offsets = _constants(permutations, seed)
    low = np.empty((len(starts), permutations), np.uint64)
    high = np.empty_like(low)
    if len(starts):
        scratch = np.empty_like(hashes)
        for k in range(permutations):
            np.bitwise_xor(hashes, offsets[k], out=scratch)
            np.multiply(scratch, factors[k], out=scratch)
            low[:, k] = np.minimum.reduceat(scratch, starts)
            high[:, k] = np.maximum.reduceat(scratch, starts)
    return low, high


def band_keys(low: np.ndarray, high: np.ndarray, rows: int = ROWS) -> np.ndarray:
    """One bucket key per set and band, minima first."""
    keys = []
    for part in (low, high):
        for first in range(0, part.shape[1] - rows + 1, rows):
            key = np.full(len(part), np.uint64(len(keys)))
            for r in range(first, first + rows):
                key = mix(key ^ part[:, r])
            keys.append(key)
    return np.stack(keys, axis=1).view(np.int64)


SKETCH_DDL = "doc_id long, n int, k1 long, k2 long, bands array<long>"


def sketches(docs: DataFrame) -> DataFrame:
    """Set size, a 128-bit set key and the band keys of each (doc_id, text)."""

    def run(batches):
        for batch in batches:
            at = 0
            for hashes, bounds in shingle_sets(batch.column(1)):
                sizes = np.diff(bounds)
                n, full = len(sizes), sizes > 0
                k1, k2 = set_keys(hashes, bounds)
                keys = band_keys(*signatures(hashes, bounds))
                edges = np.concatenate([[0], np.cumsum(np.where(full, keys.shape[1], 0))]).astype(np.int32)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(at, n), pa.array(sizes.astype(np.int32)), pa.array(k1), pa.array(k2), pa.ListArray.from_arrays(pa.array(edges), pa.array(keys.ravel()))],
                    ["doc_id", "n", "k1", "k2", "bands"],
                )
                at += n

    return docs.mapInArrow(run, SKETCH_DDL)


def set_keys(hashes: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A 128-bit key of each set; 0 of an empty one."""
    full = np.diff(bounds) > 0
    k1, k2 = np.zeros(len(full), np.uint64), np.zeros(len(full), np.uint64)
    if full.any():
        k1[full] = np.add.reduceat(hashes, bounds[:-1][full])
        k2[full] = np.add.reduceat(mix(hashes), bounds[:-1][full])
    return k1.view(np.int64), k2.view(np.int64)


def full_sets(docs: DataFrame) -> DataFrame:
    """(doc_id, k1, k2, shingles): the distinct shingle hashes themselves, and their set key."""

    def run(batches):
        for batch in batches:
            at = 0
            for hashes, bounds in shingle_sets(batch.column(1)):
                n = len(bounds) - 1
                keys = map(pa.array, set_keys(hashes, bounds))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, n), *keys, pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(hashes.view(np.int64)))], ["doc_id", "k1", "k2", "shingles"])
                at += n

    return docs.mapInArrow(run, "doc_id long, k1 long, k2 long, shingles array<long>")


def _close(a: str, b: str, share: int):
    """Sizes that still allow the share."""
    return 100 * F.least(a, b) >= share * F.greatest(a, b)


def confirmed(pairs: DataFrame, sets: DataFrame, share: int) -> DataFrame:
    """Pairs (a, b) whose full sets overlap enough."""
    first = pairs.join(sets.select(F.col("doc_id").alias("a"), F.col("shingles").alias("sa")), "a")
    both = first.join(sets.select(F.col("doc_id").alias("b"), F.col("shingles").alias("sb")), "b")
    shared = F.size(F.array_intersect("sa", "sb"))
    return both.where(100 * shared >= share * (F.size("sa") + F.size("sb") - shared)).select("a", "b")


def near_duplicates(df: DataFrame, id_col: str, text_col: str, share: int = SHARE) -> DataFrame:
    """doc_id, n_shingles, component_id and kept for each row of df."""
    docs = df.select(df[id_col].cast("long").alias("doc_id"), df[text_col].alias("text"))
    sketch = written(sketches(docs), "sketches")
    rows = sketch.select("doc_id", "n", "k1", "k2")
    chosen = rows.where("n > 0 and doc_id is not null").groupBy("doc_id").agg(F.min(F.struct("k1", "k2")).alias("k"))
    folded = written(chosen.groupBy("k.k1", "k.k2").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies")), "folded")
    banded = sketch.join(folded.select(F.col("rep").alias("doc_id"), "k1", "k2"), ["doc_id", "k1", "k2"], "left_semi").select("doc_id", "n", F.explode("bands").alias("key"))
    sizes = banded.groupBy("key").agg(F.count("*").alias("size"), F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high").select("key", "size")
    buckets = written(banded.join(sizes, "key"), "buckets")
    weight = buckets.groupBy("doc_id").agg(F.sum("size").alias("weight"))
    centres = buckets.join(weight, "doc_id").groupBy("key").agg(F.max_by(F.struct("doc_id", "n"), F.struct("weight", -F.col("doc_id"))).alias("centre"))
    starred = written(buckets.join(centres, "key").select("key", "doc_id", "n", F.col("centre.doc_id").alias("hub"), F.col("centre.n").alias("hub_n")), "starred")
    tested = starred.where((F.col("doc_id") != F.col("hub")) & _close("n", "hub_n", share))
    tested = written(tested.select(F.least("doc_id", "hub").alias("a"), F.greatest("doc_id", "hub").alias("b")).distinct(), "pairs")
    ids = starred.select("doc_id").distinct()
    sets = full_sets(docs.join(ids, "doc_id", "left_semi")).where(F.size("shingles") > 0)
    sets = written(sets.groupBy("doc_id").agg(F.min_by("shingles", F.struct("k1", "k2")).alias("shingles")), "sets")
    links = written(confirmed(tested, sets, share), "links")
    labels = components(links)
    open_pairs = written(across(starred, labels, sets, share).join(tested, ["a", "b"], "left_anti"), "pairs")
    if not open_pairs.isEmpty():
        labels = components(links.unionByName(written(confirmed(open_pairs, sets, share), "links")))
    of_set = folded.join(labels, folded["rep"] == labels["id"], "left").select("k1", "k2", "copies", F.coalesce("component", "rep").alias("found"))
    # Sets of many copies come by broadcast, so that no task gets all rows of one set; there are at most HOT_SETS of them.
    hot = F.broadcast(of_set.where(F.col("copies") > max(LEAST_COPIES, sketch.count() // HOT_SETS)).select("k1", "k2", "found"))
    full = rows.where("n > 0")
    light = full.join(hot, ["k1", "k2"], "left_anti").join(of_set.select("k1", "k2", "found"), ["k1", "k2"], "left")
    placed = light.unionByName(full.join(hot, ["k1", "k2"])).unionByName(rows.where("n = 0").withColumn("found", F.lit(None).cast("long")))
    out = placed.select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), F.coalesce("found", "doc_id")).alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def _need(n, other, share: int):
    """Shingles that linked sets of some sizes share at least."""
    return F.ceil(share * (n + other) / (100 + share)).cast("int")


def _prefixes(members: DataFrame, classes: DataFrame, own: str, other: str) -> DataFrame:
    """For each member and each size class of partners: its first n - need + 1 tokens, with their places; those that no other member has are left out."""
    x = members.join(classes, "hub").withColumn("c", F.explode("classes")).where(F.col("c.most") * 100 >= F.col("least") * F.col("n")).where(F.col("n") * 100 >= F.col("least") * F.col("c.least"))
    need = _need(F.col("n"), F.greatest(F.col("c.least"), F.ceil(F.col("least") * F.col("n") / 100)), F.col("least"))
    x = x.withColumn("room", (F.col("n") - need + 1 - F.col("lone")).cast("int")).where("room > 0")
    x = x.select("hub", "doc_id", "n", "component", "outside", "common", "lone", F.col("c.class").alias(other), F.col("class").alias(own), F.posexplode(F.slice("tokens", F.lit(1), F.col("room"))).alias("at", "token"))
    return x.withColumn("at", F.col("at") + F.col("lone")).drop("lone")


def _beside_hubs(marked: DataFrame, sets: DataFrame) -> DataFrame:
    """Members with their hub's component and shingles. A hub of many members is dealt over several tasks; at most HOT_SETS hubs are, and their numbers of tasks are broadcast."""
    most = max(LEAST_COPIES, marked.count() // HOT_SETS)
    large = marked.groupBy("hub").agg(F.count("*").alias("members")).where(F.col("members") > most)
    large = F.broadcast(large.select("hub", F.ceil(F.col("members") / most).cast("int").alias("parts")))
    part = F.coalesce(F.pmod(F.xxhash64("doc_id"), F.col("parts")), F.lit(0)).cast("int")
    members = marked.where("hub <> doc_id").join(large, "hub", "left").withColumn("part", part).drop("parts")
    hubs = marked.where("hub = doc_id").select("hub", F.col("component").alias("hub_component")).join(sets.select(F.col("doc_id").alias("hub"), F.col("shingles").alias("of_hub")), "hub")
    hubs = hubs.join(large, "hub", "left").withColumn("part", F.explode(F.sequence(F.lit(0), F.coalesce("parts", F.lit(1)) - 1))).drop("parts")
    return members.join(hubs, ["hub", "part"]).drop("part")


def across(starred: DataFrame, labels: DataFrame, sets: DataFrame, share: int) -> DataFrame:
    """The pairs of bucket members in different components that can be links, given the sets' overlaps with the bucket's hub.

    Of two members in different components one at least, u, is outside the hub's component. Linked sets share need = share / (100 + share) of their total size, so
    under any common order of tokens they share one among the first n - need + 1 of either. The order here is that of the hub: tokens outside it first, the rarest among its
    members before others, then its own. What two members share of the hub is at most the lesser of their overlaps with it, so a token outside the hub counts only where enough of them
    are still to come. Far members thus meet on their few rare tokens only, and members near the hub meet none of those. Partners are
    taken by size class, so that need is nearly exact before the join. Nothing is joined on the hub alone.
    """
    marked = starred.join(labels.select(F.col("id").alias("doc_id"), "component"), "doc_id", "left").withColumn("component", F.coalesce("component", "doc_id"))
    mixed = marked.groupBy("key").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low < high").select("key")
    marked = written(marked.join(mixed, "key", "left_semi").select("hub", "doc_id", "n", "component").distinct(), "mixed")
    with_hub = _beside_hubs(marked, sets)
    size_class = F.floor(F.log(F.col("n").cast("double")) / F.lit(SIZE_STEP)).cast("int")
    members = with_hub.join(sets, "doc_id").select(
        "hub", "doc_id", "n", "component", (F.col("component") != F.col("hub_component")).alias("outside"), size_class.alias("class"),
        F.array_except("shingles", "of_hub").alias("extra"), F.array_sort(F.array_intersect("shingles", "of_hub")).alias("held"),
    )
    members = written(members, "members")
    often = members.select("hub", F.explode("extra").alias("token")).groupBy("hub", "token").agg(F.count("*").alias("often")).where("often > 1")
    met = members.select("hub", "doc_id", F.explode("extra").alias("token")).join(often, ["hub", "token"]).groupBy("hub", "doc_id").agg(F.array_sort(F.collect_list(F.struct("often", "token"))).alias("met"))
    ranked = members.join(met, ["hub", "doc_id"], "left").withColumn("met", F.coalesce(F.col("met.token"), F.array().cast("array<long>")))
    ranked = ranked.select("hub", "doc_id", "n", "component", "outside", "class", F.size("held").alias("common"), (F.size("extra") - F.size("met")).alias("lone"), F.concat("met", "held").alias("tokens"), F.lit(share).alias("least"))
    ranked = written(ranked, "ranked")
    sizes = ranked.groupBy("hub", "class").agg(F.min("n").alias("least"), F.max("n").alias("most"), F.min(F.when(F.col("outside"), F.col("n"))).alias("least_out"), F.max(F.when(F.col("outside"), F.col("n"))).alias("most_out"))
    of_all = sizes.groupBy("hub").agg(F.collect_list(F.struct("class", "least", "most")).alias("classes"))  # as many as there are size classes
    of_outside = sizes.where("least_out is not null").groupBy("hub").agg(F.collect_list(F.struct("class", F.col("least_out").alias("least"), F.col("most_out").alias("most"))).alias("classes"))
    u = _prefixes(ranked.where("outside"), of_all, "class", "other_class")
    v = _prefixes(ranked, of_outside, "other_class", "class")
    v = v.select("hub", "class", "other_class", "token", *(F.col(c).alias(f"other_{c}") for c in ("doc_id", "n", "component", "outside", "common", "at")))
    extra, other_extra = F.col("n") - F.col("common"), F.col("other_n") - F.col("other_common")
    shared = F.least("common", "other_common")
    to_come = F.when(F.col("at") < extra, F.least(extra - F.col("at"), other_extra - F.col("other_at")) + shared).otherwise(F.least(F.col("n") - F.col("at"), F.col("other_n") - F.col("other_at")))
    apart = (F.col("component") != F.col("other_component")) & (~F.col("other_outside") | (F.col("doc_id") < F.col("other_doc_id"))) & _close("n", "other_n", share)
    pairs = u.join(v, ["hub", "class", "other_class", "token"]).where(apart & (to_come >= _need(F.col("n"), F.col("other_n"), share)))
    return pairs.select(F.least("doc_id", "other_doc_id").alias("a"), F.greatest("doc_id", "other_doc_id").alias("b")).distinct()


def op2_min_max_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"), "doc_id", "text")


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Pipeline stage: the documents that are the least of their component, once each, with their own columns."""
    keep = near_duplicates(docs, id_col, text_col).where("kept and doc_id is not null").select(F.col("doc_id").alias(id_col)).distinct()
    keyed, unkeyed = docs.where(F.col(id_col).isNotNull()), docs.where(F.col(id_col).isNull())
    order = F.struct(F.coalesce(F.col(text_col), F.lit("")), F.xxhash64(*docs.columns))
    one = keyed.join(keep, id_col, "left_semi").groupBy(id_col).agg(F.min_by(F.struct(*docs.columns), order).alias("row"))
    return one.select("row.*").unionByName(unkeyed)
