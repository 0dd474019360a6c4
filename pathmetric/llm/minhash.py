"""MinHash near-dedup with tensored banding, verified on whole shingle sets."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import LOCAL_EDGES, settle_locally
from .common import Scratch, connected_components
from .textops import IS_SPACE, SLICE_BYTES, bounds, mix, slices, word_hashes

#: Words of a shingle, least similarity (per cent), small hash collections, minhashes in each.
WORDS, PERCENT, COLLECTIONS, PER_COLLECTION = 5, 75, 16, 2
#: A table's bucket with more members in several components is compared in blocks of so many.
BUCKET_ROWS = 2048
#: What a row of a bucket meets: all rows; those that come to it; the residents (sorted in this order).
_EITHER, _RESIDENT, _PROBE = 0, 1, 2
#: Pairs go on to the exact check if so many of the 32 minhashes agree and the one-permutation bins
#: come within SLACK deviations of the similarity; a pair at 0.75 fails either some four times in a million.
LEAST_AGREEING, SLACK = 13, 4.5
#: Bins of one permutation: the hash range is cut in BINS parts, the least shingle of each is kept.
BINS = 256
#: Partners drawn for a member outside its buckets' main components, and those of them that are verified;
#: this only saves work: what it does not link is compared in full afterwards.
DRAWN, TRIED = 8, 4
#: Documents of one side of a verified block; pairs of a bucket looked at in one step.
BLOCK_DOCS, STEP_PAIRS = 128, 1 << 16

_TERM = mix(np.arange(11, 11 + WORDS, dtype=np.uint64)) | np.uint64(1)
_N = COLLECTIONS * PER_COLLECTION
_MUL = mix(np.arange(1001, 1001 + _N, dtype=np.uint64)) | np.uint64(1)
_ADD = mix(np.arange(5001, 5001 + _N, dtype=np.uint64))


def shingle_sets(column, words: int = WORDS, most: int = SLICE_BYTES):
    """Per slice ``(first row, end row, hashes, cuts)``: each text's distinct shingles, sorted.

    A text with fewer words has one shingle, its whole sequence; one without words has none.
    """
    for at, end, raw, off in slices(column, most):
        n = end - at
        h, doc = word_hashes(raw, off, ~IS_SPACE)
        cut = bounds(doc, n)
        have = np.diff(cut)
        count = np.where(have > 0, np.maximum(have - words + 1, 1), 0)
        first = np.repeat(cut[:-1] - np.concatenate([[0], np.cumsum(count)[:-1]]), count) + np.arange(count.sum())
        left = np.repeat(cut[1:], count) - first
        term = np.zeros(len(first), np.uint64)
        for k in range(words):
            here = left > k
            term[here] += h[first[here] + k] * _TERM[k]
        shingle = mix(term + np.minimum(left, words).astype(np.uint64))
        begin = np.concatenate([[0], np.cumsum(count)])
        sets = [np.unique(shingle[begin[k] : begin[k + 1]]) for k in range(n)]
        sizes = np.array([len(s) for s in sets], np.int64)
        yield at, end, np.concatenate(sets) if sets else shingle, np.concatenate([[0], np.cumsum(sizes)])


def sketch(hashes: np.ndarray, cuts: np.ndarray) -> tuple[np.ndarray, ...]:
    """For each non-empty set (zeros else): collection keys; one byte of each minhash and of each bin; half of each key; digests."""
    n = len(cuts) - 1
    full = np.flatnonzero(np.diff(cuts) > 0)
    low = np.zeros((n, _N), np.uint64)
    digest = np.zeros((n, 2), np.uint64)
    if len(full):
        start = cuts[:-1][full]
        for k in range(_N):
            low[full, k] = np.minimum.reduceat(hashes * _MUL[k] + _ADD[k], start)
        digest[full, 0] = np.add.reduceat(mix(hashes ^ np.uint64(0x5851F42D4C957F2D)), start)
        digest[full, 1] = np.add.reduceat(mix(hashes + np.uint64(0x14057B7EF767814F)), start)
    low = mix(low)
    pairs = low.reshape(n, COLLECTIONS, PER_COLLECTION)
    keys = pairs[:, :, 0].copy()
    for k in range(1, PER_COLLECTION):
        keys = mix(keys * np.uint64(3) + pairs[:, :, k])
    packed = np.ascontiguousarray((low & np.uint64(255)).astype(np.uint8)).view(np.int64).reshape(n, -1)
    bins = np.zeros((n, BINS), np.uint8)
    # Sets are sorted: a bin's least shingle is the first with its leading bits.  Zero marks an empty bin.
    place = np.repeat(np.arange(n), np.diff(cuts)) * BINS + (hashes >> np.uint64(64 - BINS.bit_length() + 1)).astype(np.int64)
    least = np.flatnonzero(np.diff(place, prepend=-1))
    bins[place[least] // BINS, place[least] % BINS] = mix(hashes[least]) % np.uint64(255) + np.uint64(1)
    marks = np.ascontiguousarray((keys >> np.uint64(32)).astype(np.uint32)).view(np.int64).reshape(n, -1)
    return keys.view(np.int64), packed, bins.view(np.int64), marks, digest.view(np.int64)


def _fixed(values: np.ndarray) -> pa.Array:
    n, width = values.shape
    return pa.ListArray.from_arrays(pa.array(np.arange(n + 1) * width, pa.int32()), pa.array(values.ravel()))


def sketch_documents(docs: DataFrame) -> DataFrame:
    """``doc_id, n_shingles, d1, d2, keys, packed, bins, marks`` for each row; no shuffle."""

    def sketched(batches):
        for b in batches:
            for at, end, hashes, cuts in shingle_sets(b.column("text")):
                keys, packed, bins, marks, digest = sketch(hashes, cuts)
                yield pa.RecordBatch.from_arrays(
                    [
                        b.column("doc_id").slice(at, end - at),
                        pa.array(np.diff(cuts)),
                        pa.array(digest[:, 0].copy()),
                        pa.array(digest[:, 1].copy()),
                        _fixed(keys),
                        _fixed(packed),
                        _fixed(bins),
                        _fixed(marks),
                    ],
                    ["doc_id", "n_shingles", "d1", "d2", "keys", "packed", "bins", "marks"],
                )

    return docs.select("doc_id", "text").mapInArrow(
        sketched, "doc_id long, n_shingles long, d1 long, d2 long, keys array<long>, packed array<long>, bins array<long>, marks array<long>"
    )


def set_table(docs: DataFrame) -> DataFrame:
    """``doc_id, shingles``: whole sets."""

    def made(batches):
        for b in batches:
            for at, end, hashes, cuts in shingle_sets(b.column("text")):
                lists = pa.ListArray.from_arrays(pa.array(cuts, pa.int32()), pa.array(hashes.view(np.int64)))
                yield pa.RecordBatch.from_arrays([b.column("doc_id").slice(at, end - at), lists], ["doc_id", "shingles"])

    return docs.select("doc_id", "text").mapInArrow(made, "doc_id long, shingles array<long>")


def _zero_bytes(word):
    """How many bytes of a 64-bit word are zero."""
    for fold in (4, 2, 1):  # gathers each byte's bits in its lowest
        word = word.bitwiseOR(F.shiftrightunsigned(word, fold))
    return 8 - F.bit_count(word.bitwiseAND(F.lit(0x0101010101010101)))


def _agreeing_minhashes():
    return sum((_zero_bytes(F.col("pa")[k].bitwiseXOR(F.col("pb")[k])) for k in range(1, _N // 8)), _zero_bytes(F.col("pa")[0].bitwiseXOR(F.col("pb")[0])))


def _zero_bins(join):
    """Over the bins of both ends (a loop, not unrolled: the generated code stays small)."""
    return F.aggregate(F.zip_with("ba", "bb", join), F.lit(0), lambda n, w: n + _zero_bytes(w))


def _likely(percent: int):
    """Sizes that allow the similarity, minhashes and bins that make it likely."""
    small, large = F.least("na", "nb"), F.greatest("na", "nb")
    empty = _zero_bins(lambda x, y: x.bitwiseOR(y))
    same = _zero_bins(lambda x, y: x.bitwiseXOR(y)) - empty
    # The bins that hold anything sample the union without replacement; at the bound it has this size.
    full, share = (F.lit(BINS) - empty).cast("double"), percent / 100
    union = F.greatest((F.col("na") + F.col("nb")) / (1 + share), full)
    spread = F.sqrt(share * (1 - share) * full * (union - full) / F.greatest(union - 1, F.lit(1.0)))
    near = same >= share * full - SLACK * spread - 1
    return (100 * small >= percent * large) & (_agreeing_minhashes() >= LEAST_AGREEING) & near


def _verify(placed: DataFrame, sets: DataFrame, percent: int, scratch: Scratch) -> DataFrame:
    """The pairs of ``placed(a, b, block)`` (a written table) whose whole sets reach the similarity.

    Pairs meet in blocks of at most about ``BLOCK_DOCS`` documents on either side (see ``_places``):
    a set travels once to a block, not once to a pair.
    """
    ends = placed.select(F.col("a").alias("doc_id"), "block").unionByName(placed.select(F.col("b").alias("doc_id"), "block"))
    ends = ends.groupBy("doc_id").agg(F.collect_set("block").alias("blocks"))
    # Written first: its size is known then, and where it is small no set is shuffled to meet it.
    shipped = scratch.save(ends).join(sets, "doc_id").select(F.explode("blocks").alias("to_block"), "doc_id", "shingles")

    def held(pairs_table, sets_table):
        ids = sets_table.column("doc_id").to_numpy()
        order = np.argsort(ids)
        column = sets_table.column("shingles").combine_chunks()
        values, cut = column.values.to_numpy(zero_copy_only=False).view(np.uint64), np.asarray(column.offsets)
        a, b = (pairs_table.column(c).to_numpy() for c in ("a", "b"))
        left, right = (order[np.searchsorted(ids, x, sorter=order)] for x in (a, b))
        keep = np.zeros(len(a), bool)
        for k, (i, j) in enumerate(zip(left, right)):
            p, q = values[cut[i] : cut[i + 1]], values[cut[j] : cut[j + 1]]
            at = np.minimum(np.searchsorted(p, q), len(p) - 1)
            both = np.count_nonzero(p[at] == q)
            keep[k] = 100 * both >= percent * (len(p) + len(q) - both)
        return pa.table({"a": a[keep], "b": b[keep]})

    return placed.groupBy("block").cogroup(shipped.groupBy("to_block")).applyInArrow(held, "a long, b long")


def near_duplicates(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """One row per document: ``doc_id, n_shingles, component_id, kept``.

    Documents with equal sets form classes; from then on one document stands for each class.  Every
    class has ``COLLECTIONS`` small collections of minhashes.  A table's key joins two of them, so
    16 collections (32 minhashes) serve 120 tables of four minhashes; a pair at 0.75 shares none of them
    four times in 100,000.  A key can repeat only if both its collections do: keys are formed from
    those alone.  Only connections matter, so a bucket is not paired up: each member is held against
    the smallest one, then (where a bucket still spans components) against one drawn by a hash, and what
    is left is compared across components, in blocks where a bucket is large.  All links are confirmed on whole sets.

    Null, empty or blank text has no shingles and links with nothing.  Ids must identify rows; a
    repeated row counts as a copy of itself and keeps one answer.  Rows with a null id come out
    unlinked (``kept`` null).  An empty table gives no rows; other columns are ignored.
    """
    scratch = Scratch(docs.sparkSession)
    base = scratch.save(sketch_documents(docs))
    least = F.min_by(F.struct("doc_id", "keys", "packed", "bins", "marks"), "doc_id").alias("least")
    classes = base.filter("n_shingles > 0 and doc_id is not null").groupBy("d1", "d2", "n_shingles").agg(least)
    reps = scratch.save(classes.select("d1", "d2", "n_shingles", "least.*"))
    classes = reps.select("d1", "d2", "n_shingles", F.col("doc_id").alias("rep"))

    cells = reps.select("doc_id", F.posexplode("keys").alias("i", "key"))
    shared = scratch.save(cells.groupBy("i", "key").agg(F.count("*").alias("n")).filter("n > 1").select("i", "key"))
    live = scratch.save(
        cells.join(shared, ["i", "key"])
        .groupBy("doc_id")
        .agg(F.array_sort(F.collect_list(F.struct("i", "key"))).alias("cells"))
        .filter(F.size("cells") > 1)
    )
    tables = live.select("doc_id", F.inline(_pair_keys("cells")))
    buckets = scratch.save(
        tables.groupBy("key").agg(F.min("doc_id").alias("pivot"), F.count("*").alias("n")).filter("n > 1")
    )
    members = scratch.save(tables.join(buckets, "key").select("key", "i", "j", "doc_id", "pivot"))

    teams = scratch.save(members.groupBy("doc_id").agg(F.min("pivot").alias("team")))
    facts = _places(teams).join(reps.select("doc_id", "n_shingles", "packed", "bins", "marks"), "doc_id").dropDuplicates(["doc_id"])
    facts = scratch.save(facts)
    texts = docs.select("doc_id", "text").join(teams.select("doc_id").hint("shuffle_hash"), "doc_id", "left_semi").dropDuplicates(["doc_id"])
    sets = scratch.save(set_table(texts))
    star = _end(facts.filter("doc_id <> team"), "a", "team").withColumnRenamed("team", "b")
    star = scratch.save(_likely_pairs(star.join(_end(facts, "b"), "b"), percent).select("a", "b", "block"))
    links = scratch.save(_verify(star, sets, percent, scratch))
    comps = _components(links, scratch)
    for candidates in (_drawn_partners, _all_partners):
        state = _mixed_buckets(members, comps, scratch)
        if state.isEmpty():
            break
        pairs = scratch.save(candidates(state, facts, live, percent).select("a", "b", "block"))
        links = scratch.save(links.unionByName(_verify(pairs, sets, percent, scratch)))
        comps = _components(links, scratch)

    of_class = classes.join(comps, classes["rep"] == comps["id"], "left").select(
        "d1", "d2", "n_shingles", F.coalesce("component", "rep").alias("component")
    )
    of_class = scratch.save(of_class)
    out = base.select("doc_id", "n_shingles", "d1", "d2").join(of_class, ["d1", "d2", "n_shingles"], "left")
    component = F.coalesce("component", "doc_id")
    return out.select("doc_id", "n_shingles", component.alias("component_id"), (F.col("doc_id") == component).alias("kept"))


def _pair_keys(cells: str):
    """Table keys of all pairs of a document's collections."""
    last = F.size(cells) - 1
    return F.flatten(
        F.transform(
            F.sequence(F.lit(0), last - 1),
            lambda i: F.transform(
                F.sequence(i + 1, last),
                lambda j: F.struct(
                    F.xxhash64(F.col(cells)[i]["i"], F.col(cells)[i]["key"], F.col(cells)[j]["i"], F.col(cells)[j]["key"]).alias("key"),
                    F.col(cells)[i]["i"].alias("i"),
                    F.col(cells)[j]["i"].alias("j"),
                ),
            ),
        )
    )


def _places(teams: DataFrame) -> DataFrame:
    """``teams(doc_id, team)`` plus ``place``: teams are dealt in parts of about ``BLOCK_DOCS`` documents; two places make a block of pairs."""
    large = teams.groupBy("team").agg(F.ceil(F.count("*") / BLOCK_DOCS).alias("blocks")).filter("blocks > 1")
    part = F.pmod(F.xxhash64("doc_id"), F.coalesce("blocks", F.lit(1)))
    return teams.join(large, "team", "left").select("doc_id", "team", F.xxhash64("team", part).alias("place"))


def _components(links: DataFrame, scratch: Scratch) -> DataFrame:
    """Components of the written ``links``; few links need no shuffle (``settle_locally`` bears repeated ones)."""
    if links.count() <= LOCAL_EDGES:
        return scratch.save(links.coalesce(1).mapInArrow(settle_locally, "id long, component long"))
    return connected_components(links.select(F.col("a").alias("u"), F.col("b").alias("v")), scratch)


def _end(facts: DataFrame, c: str, *more: str) -> DataFrame:
    names = {"doc_id": c, "n_shingles": "n" + c, "packed": "p" + c, "bins": "b" + c, "place": "at_" + c}
    return facts.select(*(F.col(k).alias(v) for k, v in names.items()), *more)


def _likely_pairs(ends: DataFrame, percent: int) -> DataFrame:
    return ends.filter(_likely(percent)).withColumn("block", F.xxhash64("at_a", "at_b"))


def _mixed_buckets(members: DataFrame, comps: DataFrame, scratch: Scratch) -> DataFrame:
    """Members of buckets that span several components: ``key, i, j, doc_id, component, main, drawn, n, outside``.

    ``main`` is a largest component, ``drawn`` the member of it that a hash draws, ``outside`` are not in it.
    """
    of = comps.select(F.col("id").alias("doc_id"), "component")
    state = members.drop("pivot").join(of, "doc_id", "left").withColumn("component", F.coalesce("component", "doc_id"))
    state = scratch.save(state)
    draw = F.min(F.struct(F.xxhash64("key", "doc_id").alias("h"), "doc_id"))["doc_id"].alias("drawn")
    sizes = state.groupBy("key", "component").agg(F.count("*").alias("n"), draw)
    top = F.max(F.struct("n", "component", "drawn")).alias("top")
    span = sizes.groupBy("key").agg(F.sum("n").alias("n"), F.count("*").alias("parts"), top).filter("parts > 1")
    mixed = scratch.save(span.select("key", F.col("top.component").alias("main"), "top.drawn", "n", (F.col("n") - F.col("top.n")).alias("outside")))
    return scratch.save(state.join(mixed, "key"))


def _drawn_partners(state: DataFrame, facts: DataFrame, live: DataFrame, percent: int) -> DataFrame:
    """Each member outside a bucket's main component with the likeliest few of those that a hash draws from it."""
    some = F.slice(F.sort_array(F.collect_set(F.struct(F.xxhash64("doc_id", "drawn").alias("h"), F.col("drawn").alias("b")))), 1, DRAWN)
    pairs = state.filter("component <> main").groupBy(F.col("doc_id").alias("a")).agg(some.alias("some")).select("a", F.explode("some.b").alias("b"))
    rated = _likely_pairs(pairs.join(_end(facts, "a"), "a").join(_end(facts, "b"), "b"), percent).withColumn("same", _zero_bins(lambda x, y: x.bitwiseXOR(y)))
    best = F.slice(F.sort_array(F.collect_set(F.struct("same", "b", "block")), asc=False), 1, TRIED)  # one for each table at most
    return rated.groupBy("a").agg(best.alias("best")).select("a", F.inline("best")).select("a", "b", "block")


def _all_partners(state: DataFrame, facts: DataFrame, live: DataFrame, percent: int) -> DataFrame:
    """Likely pairs across the components of a bucket, each at the first table that its ends share.

    One end of a pair lies outside the bucket's main component: only those rows are held against all.
    Both sides of a large bucket are dealt in blocks of about ``BUCKET_ROWS``, and each block of the
    outside rows meets each block of all rows: no task holds a bucket whole and no pair is left out.
    """
    state = state.withColumn("side", F.when(F.col("n") > BUCKET_ROWS, _RESIDENT).otherwise(_EITHER))
    large = state.filter(F.col("side") == _RESIDENT)
    deal = lambda n: F.pmod(F.xxhash64(F.lit(5), "doc_id"), F.ceil(F.col(n) / BUCKET_ROWS))
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.ceil(F.col(n) / BUCKET_ROWS) - 1))
    residents = large.withColumn("q", deal("n")).withColumn("p", every("outside"))
    probes = large.filter("component <> main").withColumn("p", deal("outside")).withColumn("q", every("n")).withColumn("side", F.lit(_PROBE))
    cols = "i", "j", "side", "doc_id", "component", "main"
    dealt = residents.unionByName(probes).select(F.xxhash64("key", "p", "q").alias("key"), *cols)
    rows = state.filter(F.col("side") == _EITHER).select("key", *cols).unionByName(dealt)
    facts = facts.select("doc_id", "n_shingles", "packed", "bins", "marks", "place" if "place" in facts.columns else F.xxhash64("doc_id").alias("place"))
    rows = rows.join(facts, "doc_id").repartition(F.col("key")).sortWithinPartitions("key", "side")

    def crossed(batches):
        rest = None
        for b in batches:
            table = pa.Table.from_batches([b] if rest is None else [*rest.to_batches(), b])
            key = table.column("key").to_numpy()
            if not len(key):
                continue
            last = int(np.searchsorted(key, key[-1]))
            yield from _cross_buckets(table.slice(0, last), percent)
            rest = table.slice(last)
        if rest is not None:
            yield from _cross_buckets(rest, percent)

    pairs = rows.mapInArrow(crossed, "a long, b long, at_a long, at_b long")  # each once: at one table, from one end
    return pairs.select("a", "b", F.xxhash64("at_a", "at_b").alias("block"))


def _cross_buckets(table: pa.Table, percent: int):
    """Pairs of whole buckets (rows sorted by key) that pass all the tests, a few hundred thousand at a time."""
    if not table.num_rows:
        return
    c = {n: table.column(n).to_numpy() for n in ("key", "i", "j", "side", "doc_id", "component", "main", "n_shingles", "place")}
    fixed = lambda n, kind: table.column(n).combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(table.num_rows, -1).view(kind)
    low, bins, marks = fixed("packed", np.uint8), fixed("bins", np.uint8), fixed("marks", np.uint32)
    start = np.flatnonzero(np.concatenate([[True], c["key"][1:] != c["key"][:-1]]))
    size = np.diff(np.append(start, table.num_rows))
    met = np.add.reduceat((c["side"] != _PROBE).astype(np.int64), start)  # they come first
    first, width = np.repeat(start, size), np.repeat(met, size)
    outside = np.flatnonzero((c["component"] != c["main"]) & (c["side"] != _RESIDENT))
    at = 0
    while at < len(outside):
        total = np.cumsum(width[outside[at:]])
        take = max(1, int(np.searchsorted(total, STEP_PAIRS, "right")))
        rows = outside[at : at + take]
        at += take
        a = np.repeat(rows, width[rows])
        begin = np.cumsum(width[rows]) - width[rows]
        b = np.arange(len(a)) - np.repeat(begin - first[rows], width[rows])
        for part in range(0, len(a), STEP_PAIRS):
            keep = _crossing(a[part : part + STEP_PAIRS], b[part : part + STEP_PAIRS], c, low, bins, marks, percent)
            if len(keep[0]):
                x, y = (np.where(c["doc_id"][keep[0]] > c["doc_id"][keep[1]], *ends) for ends in (keep, keep[::-1]))
                columns = c["doc_id"][x], c["doc_id"][y], c["place"][x], c["place"][y]
                yield pa.RecordBatch.from_arrays([pa.array(v) for v in columns], ["a", "b", "at_a", "at_b"])


def _crossing(a, b, c, low, bins, marks, percent: int):
    """Row pairs of different components, at their first table, that sizes, minhashes and bins allow: cheap tests first."""
    comp, main, ids, n = c["component"], c["main"], c["doc_id"], c["n_shingles"]
    ok = (comp[a] != comp[b]) & ((comp[b] == main[a]) | (ids[a] > ids[b]))
    ok &= 100 * np.minimum(n[a], n[b]) >= percent * np.maximum(n[a], n[b])
    a, b = a[ok], b[ok]
    same = marks[a] == marks[b]
    upto = np.cumsum(same, 1)
    i, j = c["i"][a], c["j"][a]
    row = np.arange(len(a))
    # The key's collections are the first that agree: none before i, one up to j.
    ok = (upto[row, i] == 1) & (upto[row, j] == 2) & same[row, i] & same[row, j]
    a, b = a[ok], b[ok]
    ok = (low[a] == low[b]).sum(1) >= LEAST_AGREEING
    a, b = a[ok], b[ok]
    p, q = bins[a], bins[b]
    empty = ((p | q) == 0).sum(1)
    agree = (p == q).sum(1) - empty
    full, share = (BINS - empty).astype(float), percent / 100
    union = np.maximum((n[a] + n[b]) / (1 + share), full)
    spread = np.sqrt(share * (1 - share) * full * (union - full) / np.maximum(union - 1, 1))
    ok = agree >= share * full - SLACK * spread - 1
    return a[ok], b[ok]


def drop_near_copies(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """``docs`` with one document of each group; columns unchanged.  Documents without words all stay."""
    scratch = Scratch(docs.sparkSession)
    gone = scratch.save(near_duplicates(docs, percent).filter("not kept").select("doc_id").distinct())
    return docs.join(gone.hint("shuffle_hash"), "doc_id", "left_anti")
