"""Exact deduplication through an extendible-hash index on shared files (native).

Texts are equal when they are identical after all ASCII white space is deleted.  One scan of the texts
writes narrow entries (id, 64-bit key, SHA-256, length); everything after works on those:

1. entries are pre-aggregated to one record per (key, digest) chain before they are shuffled, so a
   group that holds a third of all rows costs each task one record;
2. the directory starts with one bucket and doubles while a bucket is overfull; only overfull buckets
   split, so buckets have local depths.  The histogram that drives it has at most ``2**max_depth`` rows;
3. slots are dealt to owner tasks in contiguous key ranges of about equal numbers of chains; an owner
   writes the records of its range, in bucket and key order, to shared files;
4. a lookup goes through the directory: the leading bits of an entry's key name a slot, the slot names the
   bucket, and the entry is matched with the chains of that bucket alone;
5. chains with more than one entry are verified on bytes: the whole normalised texts of
   candidate keys are compared (grouped, with map-side combine); texts that share a key but differ are
   chained apart.

Edge cases: null text equals the empty text and texts of white space only; repeated ids are separate
rows of one group (the count holds both); ties on length go to the smallest id, null ids last; an empty
table gives an empty result; further columns are ignored by :func:`dedup_index` and kept by
:func:`keep_first`.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..storage import broadcast_if_small, discard, materialize

ASCII_SPACE = r"[\x20\x09-\x0D]+"
#: Chains per bucket before it splits, and bits of the deepest directory (a million slots).
CAPACITY = 1 << 16
DEEPEST = 20


def normalised(text: Column) -> Column:
    return F.regexp_replace(F.coalesce(text, F.lit("")), ASCII_SPACE, "")


def key_of(norm: Column) -> Column:
    return F.xxhash64(norm)


def _slot(depth: int) -> Column:
    return F.shiftrightunsigned("key", 64 - depth).cast("int")


def _depth_for(chains: DataFrame, capacity: int) -> int:
    """Bits at which buckets of evenly hashed chains are a sixteenth full, so that uneven ones can split too."""
    return min(DEEPEST, max(12, 4 + (chains.count() // capacity).bit_length()))


def directory(chains: DataFrame, capacity: int = CAPACITY, max_depth: int | None = None, owners: int = 1) -> DataFrame:
    """Extendible-hash directory: rows of (bucket, lo, hi, depth, chains, owner).

    A row is a range of slots of one bucket that one owner task writes.  The driver sees only the histogram over
    ``2**max_depth`` slots, at most ``2**DEEPEST``; unless given, the depth grows with the number of chains.  A
    bucket still overfull at that depth keeps its overflow as rows of files, not memory of a task.
    """
    spark = chains.sparkSession
    max_depth = max_depth or _depth_for(chains, capacity)
    sums = [[0] * (1 << d) for d in range(max_depth + 1)]
    for r in chains.groupBy(_slot(max_depth).alias("slot")).agg(F.count(F.lit(1)).alias("n")).collect():
        sums[max_depth][r.slot] = r.n
    for d in range(max_depth - 1, -1, -1):
        sums[d] = [sums[d + 1][2 * i] + sums[d + 1][2 * i + 1] for i in range(1 << d)]
    buckets, open_ = [], [(0, 0)]  # (depth, prefix) of buckets that may have to split
    while open_:  # each turn doubles the directory once
        deeper = []
        for depth, prefix in open_:
            if sums[depth][prefix] > capacity and depth < max_depth:
                deeper += [(depth + 1, 2 * prefix), (depth + 1, 2 * prefix + 1)]
            else:
                width = 1 << (max_depth - depth)
                buckets.append((prefix * width, (prefix + 1) * width - 1, depth))
        open_ = deeper
    total, before, rows = max(1, sums[0][0]), 0, []
    for bucket, (lo, hi, depth) in enumerate(sorted(buckets)):
        begin = lo
        for slot in range(lo, hi + 1):
            owner, held = before * owners // total, sums[max_depth][slot]
            if slot > begin and owner != rows[-1][5]:
                begin = slot
            if slot == begin:
                rows.append([bucket, slot, slot, depth, held, min(owner, owners - 1)])
            else:
                rows[-1][2], rows[-1][4] = slot, rows[-1][4] + held
            before += held
    return spark.createDataFrame([tuple(r) for r in rows], "bucket int, lo int, hi int, depth int, chains long, owner int")


def _routed(keyed: DataFrame, dir_: DataFrame, max_depth: int) -> DataFrame:
    """Adds the bucket and owner that the directory names for the leading bits of ``key``.

    The directory is sent whole: at most ``2**DEEPEST`` slots of three numbers.
    """
    slots = dir_.select("bucket", "owner", F.explode(F.sequence("lo", "hi")).alias("slot"))
    return keyed.withColumn("slot", _slot(max_depth)).join(F.broadcast(slots), "slot").drop("slot")


def _best() -> Column:
    return F.min(F.struct((-F.col("n_chars")).alias("shorter"), F.col("doc_id").isNull().alias("no_id"), F.col("doc_id").alias("id"))).alias("best")


def build_index(entries: DataFrame, capacity: int = CAPACITY, max_depth: int | None = None) -> tuple[DataFrame, DataFrame, int]:
    """Index of chains on shared files, its directory and that one's depth.

    entries: key, digest, n_chars, doc_id.  Index rows: bucket, key, digest, keep_id, group_size.
    """
    spark = entries.sparkSession
    chains = materialize(entries.groupBy("key", "digest").agg(_best(), F.count(F.lit(1)).alias("group_size")).select("key", "digest", F.col("best.id").alias("keep_id"), "group_size"), "dedup-chains")
    max_depth = max_depth or _depth_for(chains, capacity)
    owners = int(spark.conf.get("spark.sql.shuffle.partitions"))
    dir_ = directory(chains, capacity, max_depth, owners)
    owned = _routed(chains, dir_, max_depth).repartitionById(owners, "owner").sortWithinPartitions("bucket", "key", "digest")
    index = materialize(owned.select("bucket", "key", "digest", "keep_id", "group_size"), "dedup-index")
    discard(chains)
    return index, dir_, max_depth


def _named(docs: DataFrame, key: Callable[[Column], Column], digest: Callable[[Column], Column] | None) -> DataFrame:
    """``docs`` with the normalised text, its key and its digest."""
    named = docs.withColumn("norm", normalised(F.col("text")))
    return named.withColumn("key", key(F.col("norm"))).withColumn("digest", digest(F.col("norm")) if digest else F.unhex(F.sha2(F.col("norm").cast("binary"), 256)))


def entries_of(docs: DataFrame, key: Callable[[Column], Column] = key_of, digest: Callable[[Column], Column] | None = None) -> DataFrame:
    """doc_id, n_chars, key, digest and, where that isn't the SHA-256 itself, sha."""
    named = _named(docs.select("doc_id", "text"), key, digest)
    sha = [F.unhex(F.sha2(F.col("norm").cast("binary"), 256)).alias("sha")] if digest else []
    return named.select("doc_id", F.length(F.coalesce("text", F.lit(""))).cast("long").alias("n_chars"), "key", "digest", *sha)


def verified_chains(docs: DataFrame, index: DataFrame, key: Callable[[Column], Column] = key_of, digest: Callable[[Column], Column] | None = None) -> DataFrame:
    """Chains of several rows whose bytes differ although key and digest agree: key, digest, n_texts.

    Candidates are the chains with more than one row; their whole normalised texts are grouped, which
    compares bytes, and equal texts combine before the shuffle.
    """
    several = index.filter(F.col("group_size") > 1).select("key", "digest")
    texts = _named(docs.select("text"), key, digest).join(broadcast_if_small(several), ["key", "digest"], "left_semi").groupBy("key", "digest", "norm").count()
    return texts.groupBy("key", "digest").agg(F.count(F.lit(1)).alias("n_texts")).filter("n_texts > 1")


def _found(docs: DataFrame, capacity: int, max_depth: int | None, key: Callable[[Column], Column], digest: Callable[[Column], Column] | None) -> tuple[DataFrame, list[DataFrame]]:
    """The rows of :func:`dedup_index` and the scratch tables that they are read from."""
    entries = materialize(entries_of(docs, key, digest), "dedup-entries")
    index, dir_, depth = build_index(entries, capacity, max_depth)
    clash = materialize(verified_chains(docs, index, key, digest), "dedup-clashes")
    probe = _routed(entries, dir_, depth).join(index, ["bucket", "key", "digest"])
    columns = ["doc_id", "keep_id", "group_size", F.lower(F.hex("sha" if digest else "digest")).alias("text_sha256")]
    if clash.isEmpty():
        found = probe.select(*columns)
    else:
        found = probe.join(clash, ["key", "digest"], "left_anti").select(*columns).unionByName(_split_chains(docs, clash, key, digest))
    kept = F.col("doc_id").eqNullSafe(F.col("keep_id"))
    return found.select("doc_id", "keep_id", F.col("group_size").cast("long").alias("group_size"), kept.alias("kept"), "text_sha256"), [entries, index, clash]


def dedup_index(docs: DataFrame, capacity: int = CAPACITY, max_depth: int | None = None, key: Callable[[Column], Column] = key_of, digest: Callable[[Column], Column] | None = None) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256.

    ``key`` and ``digest`` can be replaced by weaker functions to force collisions; results stay exact.
    """
    return _found(docs, capacity, max_depth, key, digest)[0]


def _split_chains(docs: DataFrame, clash: DataFrame, key: Callable[[Column], Column], digest: Callable[[Column], Column] | None) -> DataFrame:
    """Members of clashing chains, grouped by their bytes."""
    named = _named(docs.select("doc_id", "text"), key, digest).withColumn("n_chars", F.length(F.coalesce("text", F.lit(""))).cast("long"))
    named = named.join(broadcast_if_small(clash), ["key", "digest"], "left_semi")
    groups = named.groupBy("key", "norm").agg(_best(), F.count(F.lit(1)).alias("group_size"))
    return named.join(groups, ["key", "norm"]).select("doc_id", F.col("best.id").alias("keep_id"), "group_size", F.sha2(F.col("norm").cast("binary"), 256).alias("text_sha256"))


def keep_first(docs: DataFrame, capacity: int = CAPACITY, max_depth: int | None = None, key: Callable[[Column], Column] = key_of, digest: Callable[[Column], Column] | None = None) -> DataFrame:
    """The documents that stay, with the columns of ``docs``: one row for each distinct text.

    The ids that go are anti-joined, so that texts are shuffled only where those ids are too many to send to the
    scan.  Rows that share an id are told apart by text: of each such text one row of the id stays (the longest,
    then the greatest as read) if the index keeps that id for it.
    """
    lazy, scratch = _found(docs, capacity, max_depth, key, digest)
    found = materialize(lazy, "dedup-found")
    discard(*scratch)
    repeated = materialize(found.groupBy("doc_id").count().filter("count > 1").select("doc_id"), "dedup-repeated")
    same = lambda a, b: a["doc_id"].eqNullSafe(b["doc_id"])
    gone = found.filter(~F.col("kept")).select("doc_id")
    if repeated.isEmpty():
        gone = broadcast_if_small(gone)
        return docs.join(gone, same(docs, gone), "left_anti")
    out = broadcast_if_small(gone.unionByName(repeated).distinct())
    single = docs.join(out, same(docs, out), "left_anti")
    some = broadcast_if_small(repeated)
    again = docs.join(some, same(docs, some), "left_semi").select("doc_id", F.sha2(normalised(F.col("text")).cast("binary"), 256).alias("sha"), F.length(F.coalesce("text", F.lit(""))).alias("n"), F.struct(*docs.columns).alias("row"))
    again = again.groupBy("doc_id", "sha").agg(F.max(F.struct("n", "row")).alias("most")).select("doc_id", "sha", "most.row")
    kept = found.filter("kept").select("doc_id", F.col("text_sha256").alias("sha")).distinct()
    again = again.join(kept, same(again, kept) & (again["sha"] == kept["sha"]), "left_semi")
    return single.unionByName(again.select("row.*"))
