"""MinHash near-dedup with odd sketches.

A document's set is its distinct word shingles. Equal sets are one class. Classes share a bucket where
a band of their MinHash samples agrees; the chance to miss a pair at the threshold is
(1 - 0.8^ROWS)^BANDS. Every sample is also folded into an odd sketch, a parity bitmap; the bits in
which two sketches differ estimate their similarity, and candidate pairs estimated far below the
threshold (`MARGIN`, six and a half standard errors) go. The rest are confirmed on the full sets,
a member's likeliest pair first, then those whose ends are not yet linked.

Pairs inside a bucket are never all written out. First each member meets the bucket's least member.
What is then still apart within a bucket is compared by odd sketches of the whole sets, whose parity
bits give the number of elements that two sets do not share almost exactly. Of buckets with the very
same outsiders a member is sent to one. Members outside their bucket's main component meet their best
partners (`FAN`) in other components; in the buckets where one has more than that, every pair still
apart that the sketches leave possible (seven standard errors) is confirmed. Large buckets are dealt
out in chunks, members and outsiders alike, so a task holds two chunks at most.

Empty or null texts have empty sets and no links. A null id is linked with nothing and kept. Rows of
equal id are one node; if their texts differ, the node has the links of each. Extra columns pass through `keep`.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bitmap, common
from .common import cut, drop
from .components import components

SHINGLE, PERCENT = 5, 80
BANDS, ROWS, SKETCH_BITS, MARGIN = 32, 4, 512, 0.25
FINE_BITS, ERRORS = 4096, 7
CHUNK, FAN = 4096, 2
#: Pairs (two numbers each) that are broadcast at most; more go through a shuffle.
MOST_PAIRS = 200_000
_A = np.random.default_rng(20).integers(0, 1 << 63, 4096, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def shingle_sets(texts: list[bytes | None], size: int) -> list[np.ndarray]:
    """Sorted distinct hashes of each text's shingles; a text of fewer words is one shingle."""
    split, offs = common.space_words([t.lower() if t else t for t in texts])
    hashes = common.word_hashes([w for words in split for w in words])
    grams = common.rolling(hashes, size)
    out = []
    for a, b in zip(offs.tolist(), offs[1:].tolist(), strict=False):
        if b - a >= size:
            out.append(np.unique(grams[a : b - size + 1]))
        else:
            out.append(common.rolling(hashes[a:b] ^ np.uint64(b - a), b - a) if b > a else grams[:0])
    return out


def samples_of(values: np.ndarray, starts: np.ndarray, samples: int) -> np.ndarray:
    """MinHash samples of sets that follow one another in values, none of them empty."""
    least = np.empty((len(starts), samples), np.uint64)
    work_space = np.empty_like(values)
    for j in range(samples):
        np.multiply(values, _A[j], out=work_space)
        least[:, j] = np.minimum.reduceat(work_space, starts)
    return least


def bands_of(least: np.ndarray, rows: int) -> np.ndarray:
    """The hash of each band of `rows` samples."""
    band = np.empty((len(least), least.shape[1] // rows), np.uint64)
    for b in range(band.shape[1]):
        band[:, b] = common.mix(common.mix(least[:, b * rows : (b + 1) * rows] + np.arange(rows, dtype=np.uint64)).dot(_A[1000 : 1000 + rows]) + np.uint64(b))
    return band


_SIGNED = "doc_id bigint, n bigint, k1 bigint, k2 bigint, bands array<bigint>, sketch array<bigint>"


def signatures(docs: DataFrame, size: int, bands: int = BANDS, rows: int = ROWS, bits: int = SKETCH_BITS) -> DataFrame:
    """Set size, a 128-bit key of the set, the band hashes and the odd sketch of every document."""
    samples = bands * rows

    def work(batch):
        sets = shingle_sets(common.binary_list(batch.column("text")), size)
        n = np.array([len(s) for s in sets], np.int64)
        full = np.flatnonzero(n)
        band, odd = np.zeros((len(sets), bands), np.uint64), np.zeros((len(sets), bits // 64), np.uint64)
        k1, k2 = np.zeros(len(sets), np.uint64), np.zeros(len(sets), np.uint64)
        if len(full):
            values, starts = np.concatenate(sets), common.offsets(n[full])[:-1]
            k1[full] = np.add.reduceat(common.mix(values ^ np.uint64(1)), starts)
            k2[full] = np.add.reduceat(common.mix(values ^ np.uint64(2)), starts)
            least = samples_of(values, starts, samples)
            band[full] = bands_of(least, rows)
            place = common.mix(least ^ _A[2000 : 2000 + samples]) % np.uint64(bits)
            flips = np.bincount((np.arange(len(full))[:, None] * bits + place.astype(np.int64)).ravel(), minlength=len(full) * bits)
            odd[full] = np.packbits((flips & 1).astype(np.uint8).reshape(len(full), bits), axis=1, bitorder="little").view(np.uint64)
        lists = lambda x: pa.FixedSizeListArray.from_arrays(pa.array(x.astype(np.int64).ravel()), x.shape[1]).cast(pa.list_(pa.int64()))
        return {
            "doc_id": batch.column("doc_id"), "n": n, "k1": k1.astype(np.int64), "k2": k2.astype(np.int64),
            "bands": lists(band), "sketch": lists(odd),
        }

    return common.map_arrow(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text"), work, _SIGNED, most=1 << 20)


def estimate(differ, samples: int, bits: int):
    """Similarity from the number of differing bits, for columns or arrays."""
    if isinstance(differ, np.ndarray):
        return 1 + bits / (4 * samples) * np.log(np.maximum(1 - 2 * differ / bits, 1e-9))
    return 1 + bits / (4 * samples) * F.log(F.greatest(1 - 2 * differ / bits, F.lit(1e-9)))


def unshared(differ: np.ndarray, bits: int) -> np.ndarray:
    """Estimated number of elements in just one of two sets, from the differing bits of their sketches."""
    return -bits / 2 * np.log(np.maximum(1 - 2 * differ / bits, 1e-9))


def most_unshared(total: np.ndarray, percent: int, bits: int) -> np.ndarray:
    """The largest estimate that still allows the threshold, for sets of `total` elements together."""
    limit = total * (100 - percent) / (100 + percent)
    fade = np.exp(-4 * limit / bits)
    variance = np.maximum(bits / 4 * (1 - fade) - limit * fade, 0)
    return limit + 1 + ERRORS * np.sqrt(variance) / np.sqrt(fade)


def _likely(pairs: DataFrame, reps: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) whose sizes allow the threshold and whose sketches do not speak against it, and how likely they are."""
    left = reps.select(F.col("rep").alias("a"), F.col("n").alias("na"), F.col("sketch").alias("sa"))
    right = reps.select(F.col("rep").alias("b"), F.col("n").alias("nb"), F.col("sketch").alias("sb"))
    both = pairs.join(left, "a").join(right, "b")
    differ = F.aggregate(F.zip_with("sa", "sb", lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda s, x: s + x)
    sized = F.least("na", "nb") * 100 >= F.greatest("na", "nb") * percent
    likely = estimate(differ, BANDS * ROWS, SKETCH_BITS)
    return both.where(sized).select("a", "b", likely.alias("likely")).where(F.col("likely") >= percent / 100 - MARGIN)


def _classes(alive: DataFrame) -> DataFrame:
    """k1, k2, n, rep (least id), rows, bands and sketch of every set; only sets estimated to repeat are grouped by a shuffle."""
    shape = bitmap.shape_for(alive.count(), 1)
    scramble = lambda b: common.mix(b.column("k1").to_numpy().view(np.uint64))
    held = alive.sparkSession.sparkContext.broadcast(bitmap.merged(bitmap.sketch(alive.select("k1"), scramble, shape), shape))
    schema = common.arrow_schema(_SIGNED + ", again boolean")

    def run(batches):
        for b in batches:
            yield common.as_batch(common.dict_rows(b, again=pa.array(bitmap.test(scramble(b), held.value, shape))), schema)
        common.trim()

    marked = alive.select(*(x.split()[0] for x in _SIGNED.split(", "))).mapInArrow(run, _SIGNED + ", again boolean")
    row = ("k1", "k2", "n", "rep", "_rows", "bands", "sketch")
    once = marked.where("not again").select("k1", "k2", "n", F.col("doc_id").alias("rep"), F.lit(1).cast("bigint").alias("_rows"), "bands", "sketch")
    many = marked.where("again").groupBy("k1", "k2", "n").agg(F.min("doc_id").alias("rep"), F.count("*").alias("_rows"), F.first("bands").alias("bands"), F.first("sketch").alias("sketch"))
    return once.unionByName(many.select(*row))


def _shared_keys(classes: DataFrame) -> DataFrame:
    """rep, key of band keys estimated to occur twice or more: merged sketches sized by the classes spare the rest the shuffle."""
    shape = bitmap.shape_for(2 * classes.count() * BANDS, 1)
    scramble = lambda keys: common.mix(keys.view(np.uint64))
    flat = lambda b: b.column("bands").flatten().to_numpy()
    held = classes.sparkSession.sparkContext.broadcast(bitmap.merged(bitmap.sketch(classes.select("bands"), lambda b: scramble(flat(b)), shape), shape))
    schema = common.arrow_schema("rep bigint, key bigint")

    def run(batches):
        for b in batches:
            keys = flat(b)
            rep = np.repeat(b.column("rep").to_numpy(), np.diff(b.column("bands").offsets.to_numpy()))
            seen = bitmap.test(scramble(keys), held.value, shape)
            yield common.as_batch({"rep": rep[seen], "key": keys[seen]}, schema)
        common.trim()

    return classes.select("rep", "bands").mapInArrow(run, "rep bigint, key bigint")


def _known(ids: DataFrame, depth: int = 1):
    """A test for tasks, sized by a table of ids (one column, none null): which of an array's ids are in it, and a few that are not."""
    scramble = lambda x: common.mix(x.to_numpy().astype(np.uint64))
    shape = bitmap.shape_for(ids.count(), depth)
    held = ids.sparkSession.sparkContext.broadcast(bitmap.merged(bitmap.sketch(ids, lambda b: scramble(b.column(0)), shape), shape, least=1))
    return lambda column: bitmap.test(scramble(column), held.value, shape)


def _sets_of(docs: DataFrame, wanted: DataFrame, several: DataFrame, size: int) -> DataFrame:
    """rep and each of its full sets for wanted ids, and a few other sets: a bitmap sized by the wanted passes some.

    Only the sets of ids that have several rows are shuffled, so that each set of an id is there once.
    """
    likely, several_rows = _known(wanted), _known(several)
    ddl = "rep bigint, set_key bigint, set binary, again boolean"
    schema = common.arrow_schema(ddl)

    def run(batches):
        for part in common.slices(batches):
            part = part.filter(pa.array(likely(part.column("doc_id"))))
            sets = shingle_sets(common.binary_list(part.column("text")), size)
            blobs = [s.tobytes() for s in sets]
            keys = common.word_hashes(blobs).view(np.int64)
            again = several_rows(part.column("doc_id"))
            yield common.as_batch({"rep": part.column("doc_id"), "set_key": keys, "set": blobs, "again": again}, schema)
        common.trim()

    rows = docs.where("doc_id is not null").select(F.col("doc_id").cast("bigint").alias("doc_id"), "text")
    found = cut(rows.mapInArrow(run, ddl))
    if not several.limit(1).count():
        return found.select("rep", "set")
    once = found.where("not again").select("rep", "set")
    out = cut(once.unionByName(found.where("again").dropDuplicates(["rep", "set_key"]).select("rep", "set")))
    drop(found)
    return out


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links (u, v) among pairs (a, b), by their full sets.

    Few pairs are broadcast, so that only the sets they need are shuffled; beyond `MOST_PAIRS` all sets are.
    """
    left, right = sets.toDF("a", "sa"), sets.toDF("b", "sb")
    if pairs.count() <= MOST_PAIRS:
        left = left.join(F.broadcast(pairs), "a")
        right = right.join(F.broadcast(pairs.select("b").distinct()), "b", "left_semi")
    else:
        left = pairs.join(left, "a")
    both = left.join(right, "b")
    schema = common.arrow_schema("u bigint, v bigint")

    def run(batches):
        for b in batches:
            keep = []
            for x, y in zip(common.binary_list(b.column("sa")), common.binary_list(b.column("sb")), strict=True):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                at = np.searchsorted(x, y)
                shared = int((x[np.minimum(at, len(x) - 1)] == y).sum()) if len(x) else 0
                keep.append(100 * shared >= percent * (len(x) + len(y) - shared))
            part = b.filter(pa.array(keep, pa.bool_()))
            yield pa.RecordBatch.from_arrays([part.column("a"), part.column("b")], schema=schema)
        common.trim()

    return both.select("a", "b", "sa", "sb").mapInArrow(run, "u bigint, v bigint")


def _fine(sets: DataFrame, wanted: DataFrame, banded: bool = False) -> DataFrame:
    """rep, n and the odd sketch of the whole set, and the band hashes if asked for, of wanted sets and a few others.

    The sets are picked where they lie, by a bitmap of the wanted.
    """
    likely = _known(wanted)
    ddl = "rep bigint, n bigint, sketch array<bigint>" + ", bands array<bigint>" * banded
    schema = common.arrow_schema(ddl)

    def run(batches):
        for b in batches:
            out, sizes, bands = [], [], []
            b = b.filter(pa.array(likely(b.column("rep")), pa.bool_()))
            for blob in common.binary_list(b.column("set")):
                values = np.frombuffer(blob, np.uint64)
                flips = np.bincount((common.mix(values ^ np.uint64(3)) % np.uint64(FINE_BITS)).astype(np.int64), minlength=FINE_BITS) & 1
                out.append(np.packbits(flips.astype(np.uint8), bitorder="little").view(np.int64).tolist())
                sizes.append(len(values))
                if banded:
                    bands.append(bands_of(samples_of(values, np.zeros(1, np.int64), BANDS * ROWS), ROWS)[0].view(np.int64).tolist() if len(values) else [0] * BANDS)
            yield common.as_batch({"rep": b.column("rep"), "n": sizes, "sketch": out, "bands": bands}, schema)
        common.trim()

    return sets.select("rep", "set").mapInArrow(run, ddl)


def _apart(members: DataFrame, labels: DataFrame) -> DataFrame:
    """key, size, outer (members outside the main component), main, rep, label of the buckets that hold more than one component.

    Of buckets with the very same outsiders a member of their main component is listed in that of least key alone:
    it meets the same rows there. Size counts the members listed.
    """
    named = members.join(labels, members.rep == labels.node, "left").select("key", "rep", F.coalesce("label", "rep").alias("label"))
    sizes = named.groupBy("key", "label").agg(F.count("*").alias("_n"))
    mixed = sizes.groupBy("key").agg(F.sum("_n").alias("_all"), F.count("*").alias("_labels"), F.max(F.struct("_n", "label")).alias("_main")).where("_labels > 1")
    row = ("key", "outer", "main", "rep", "label")
    listed = cut(named.join(mixed.select("key", (F.col("_all") - F.col("_main._n")).alias("outer"), F.col("_main.label").alias("main")), "key").select(*row))
    own, others = listed.where("label = main"), listed.where("label <> main")
    mark = lambda seed: F.sum(F.xxhash64("rep", F.lit(seed)).cast("decimal(38,0)"))
    marks = others.groupBy("key").agg(mark(1).alias("_m1"), mark(2).alias("_m2"))
    first = own.join(marks, "key").groupBy("rep", "label", "main", "outer", "_m1", "_m2").agg(F.min("key").alias("key"))
    left = cut(first.select(*row).unionByName(others.select(*row)))
    out = cut(left.join(left.groupBy("key").agg(F.count("*").alias("size")), "key"))
    drop(listed, left)
    return out


def _partners(apart: DataFrame, sketches: DataFrame, percent: int) -> DataFrame:
    """All candidate pairs (a, b) between components that share a bucket."""
    return _met(apart, sketches, percent).select("a", "b").distinct()


def _met(apart: DataFrame, sketches: DataFrame, percent: int, fan: int | None = None) -> DataFrame:
    """Candidate pairs (a, b) between components that share a bucket: all, or the best `fan` of each outsider.

    Where an outsider has more than `fan`, a row of the bucket's key alone says so. A pair that shares several buckets is looked at in that of the least key alone.
    """
    full = apart.join(sketches.select("rep", "n", "sketch", "bands"), "rep")
    # every chunk of members meets every part of the outsiders, each in a group of its own
    chunks, parts = (F.ceil(F.col(c) / CHUNK).cast("int") for c in ("size", "outer"))
    every = lambda n: F.explode(F.sequence(F.lit(0), n - 1))
    dealt = lambda n: F.pmod(F.xxhash64("rep"), n).cast("int")
    row = ("rep", "label", "n", "sketch", "bands")
    own = full.select("key", dealt(chunks).alias("chunk"), every(parts).alias("part"), *row, F.lit(False).alias("asks"))
    asks = full.where("label <> main").select("key", every(chunks).alias("chunk"), dealt(parts).alias("part"), *row, F.lit(True).alias("asks"))

    def meet(table: pa.Table) -> pa.Table:
        rep, label, n = (table.column(c).to_numpy() for c in ("rep", "label", "n"))
        asking = table.column("asks").to_numpy()
        sketch, bands = (np.concatenate([c.flatten().to_numpy() for c in table.column(x).chunks]).reshape(len(rep), -1) for x in ("sketch", "bands"))
        sketch, key = sketch.view(np.uint64), table.column("key")[0].as_py()
        m, found, more = np.flatnonzero(~asking), [], False
        for q in np.flatnonzero(asking):
            at = m[(label[m] != label[q]) & (100 * np.minimum(n[m], n[q]) >= percent * np.maximum(n[m], n[q]))]
            apart_by, total = unshared(np.bitwise_count(sketch[at] ^ sketch[q]).sum(axis=1, dtype=np.int64), FINE_BITS), n[at] + n[q]
            order = np.flatnonzero(apart_by <= most_unshared(total, percent, FINE_BITS))
            common_keys = np.where(bands[at[order]] == bands[q], bands[q], np.iinfo(np.int64).max)
            order = order[common_keys.min(axis=1, initial=np.iinfo(np.int64).max) == key]
            if fan is not None and len(order) > fan:
                order, more = order[np.argsort((apart_by / total)[order], kind="stable")[:fan]], True
            found.append(np.stack([np.minimum(rep[q], rep[at[order]]), np.maximum(rep[q], rep[at[order]])]))
        pairs = np.unique(np.concatenate(found, axis=1), axis=1) if found else np.zeros((2, 0), np.int64)
        a, b = (pa.array([*p.tolist(), *([None] * more)], pa.int64()) for p in pairs)
        return pa.table({"a": a, "b": b, "key": pa.array([None] * pairs.shape[1] + [key] * more, pa.int64())})

    return own.unionByName(asks).groupBy("key", "chunk", "part").applyInArrow(meet, "a bigint, b bigint, key bigint")


def labelled(docs: DataFrame, size: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """doc_id, n (set size) and component_id (least id reached by links) of every row."""
    signed = cut(signatures(docs, size))
    alive = signed.where("n > 0 and doc_id is not null")
    classes = cut(_classes(alive))
    ids = cut(signed.select("doc_id", "n", "k1", "k2"))
    drop(signed)
    one = F.struct("k1", "k2", "n")
    several = cut(ids.where("doc_id is not null").groupBy("doc_id").agg(F.count("*").alias("_rows"), F.min(one).alias("_a"), F.max(one).alias("_z")).where("_rows > 1").select("doc_id", (F.col("_a") != F.col("_z")).alias("differ")))
    shown = cut(_shared_keys(classes))
    shared = shown.groupBy("key").agg(F.min("rep").alias("hub"), F.max("rep").alias("_last")).where("hub < _last").select("key", "hub")
    members = cut(shown.join(shared, "key"))
    drop(shown)
    tried = cut(_likely(members.where("hub < rep").select(F.col("hub").alias("a"), F.col("rep").alias("b")).distinct(), classes.select("rep", "n", "sketch"), percent))
    sets = _sets_of(docs, members.select("rep").distinct(), several.select("doc_id"), size)
    # each member meets its likeliest hub, then those of other components
    best = cut(tried.groupBy("b").agg(F.max_by("a", F.struct("likely", -F.col("a"))).alias("a")).select("a", "b"))
    nearest = cut(_confirmed(best, sets, percent).unionByName(_bridges(ids, classes, several)))
    labels = components(nearest)
    still = cut(_across(tried.select("a", "b").join(best, ["a", "b"], "left_anti"), labels))
    links = cut(nearest.unionByName(_confirmed(still, sets, percent)))
    drop(labels, nearest)
    tested = best.unionByName(still)
    inside = members.select("key", "rep")
    labels = components(links)
    apart = _apart(inside, labels)
    fine = cut(_fine(sets, apart.select("rep").distinct(), banded=True))
    met = cut(_met(apart, fine, percent, FAN))
    found = cut(met.where("key is null").select("a", "b").distinct().join(tested, ["a", "b"], "left_anti"))
    more = cut(_confirmed(found, sets, percent))
    drop(labels, apart)
    labels = components(links.unionByName(more))
    # every pair of the other buckets is confirmed or ruled out
    unsettled = cut(met.where("key is not null").select("key").distinct())
    apart = _apart(inside.join(unsettled, "key", "left_semi"), labels)
    rest = cut(_partners(apart, fine, percent).join(tested.unionByName(found), ["a", "b"], "left_anti"))
    last = cut(_confirmed(rest, sets, percent))
    drop(labels)
    labels = components(links.unionByName(more).unionByName(last))
    groups = cut(classes.where("_rows > 1").select("k1", "k2", "n", "rep"))
    drop(classes, members, several, tried, sets, best, still, links, apart, fine, met, found, more, unsettled, rest, last)
    placed = ids.join(groups, ["k1", "k2", "n"], "left")
    placed = placed.withColumn("_rep", F.when(F.col("n") > 0, F.coalesce("rep", "doc_id")).otherwise(F.col("doc_id")))
    return placed.join(labels, F.col("_rep") == F.col("node"), "left").select("doc_id", "n", F.coalesce("label", "_rep").alias("component_id"))


def _across(pairs: DataFrame, labels: DataFrame) -> DataFrame:
    """Pairs (a, b) whose ends are not yet of one component."""
    ends = pairs.join(labels.toDF("a", "_la"), "a", "left").join(labels.toDF("b", "_lb"), "b", "left")
    return ends.where(F.coalesce("_la", "a") != F.coalesce("_lb", "b")).select("a", "b")


def _bridges(ids: DataFrame, classes: DataFrame, several: DataFrame) -> DataFrame:
    """Links (u, v) from an id that several sets have to the class of each."""
    alive = ids.where("n > 0 and doc_id is not null")
    return alive.join(several.where("differ"), "doc_id", "left_semi").join(classes.select("k1", "k2", "n", "rep"), ["k1", "k2", "n"]).select(F.col("doc_id").alias("u"), F.col("rep").alias("v"))


def digests(docs: DataFrame, size: int = 2, percent: int = PERCENT) -> DataFrame:
    out = labelled(docs, size, percent)
    kept = F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True))
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id"), kept.alias("kept"))


def _without(docs: DataFrame, ids: DataFrame, gone: DataFrame) -> DataFrame:
    """The rows of docs whose id is not among the gone. ids: those of docs that are not null, once or more.

    Texts are hardly shuffled: a bitmap of the gone passes a few other ids, which are found among the ids alone and make up a second one.
    Rows outside the first stay, those in the first but not in the second go, and only rows in both meet the gone.
    """
    own, name = common.fresh(docs, "_own", "_gone")
    maybe = _known(gone, 2)

    def likely(batches):
        for b in batches:
            yield b.filter(pa.array(maybe(b.column(0)), pa.bool_()))

    spared = _known(cut(ids.mapInArrow(likely, "doc_id bigint").join(gone, "doc_id", "left_anti").distinct()), 2)
    keyed = docs.withColumn(own, F.col("doc_id").cast("bigint"))

    def rows(test):
        def run(batches):
            for b in batches:
                yield b.filter(pa.array(test(b.column(own).fill_null(0), b.column(own).is_valid().to_numpy(False)), pa.bool_()))

        return keyed.mapInArrow(run, keyed.schema)

    clear = rows(lambda ids, valid: ~(valid & maybe(ids)))
    both = rows(lambda ids, valid: valid & maybe(ids) & spared(ids))
    left = clear.unionByName(both.join(gone.toDF(name), F.col(own) == F.col(name), "left_anti"))
    return left.select(docs.columns)


def keep(docs: DataFrame, size: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """The rows of docs, all columns, that stay: of each component the least id; of rows of equal id one."""
    found = cut(labelled(docs, size, percent))
    gone = cut(found.where("doc_id <> component_id").select("doc_id").distinct())
    left = _without(docs, found.where("doc_id is not null").select("doc_id"), gone)
    twice = found.where("doc_id is not null and n > 0").groupBy("doc_id").count().where("count > 1").limit(1).count()
    if twice:
        some = left.where("doc_id is not null and text is not null").dropDuplicates(["doc_id"])
        left = some.unionByName(left.where("doc_id is null or text is null"))
    return left.select(docs.columns)
