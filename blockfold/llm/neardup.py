"""Near-duplicate groups by HyperMinHash banding with exact confirmation.

1. One pass over the texts gives each document's distinct word shingles as hashes, the set's
   size and digest, and a sketch: for each of ``REGISTERS`` buckets (each with a hash function of its own) the
   smallest value, kept as its count of leading zeros and ``MANTISSA`` bits behind them.
2. Documents with equal sets form a class; one stands for it from here on.
3. Bands of ``ROWS`` registers make bucket keys.  In every bucket the smallest id is the hub;
   each other member is paired with it (never all with all).
4. A pair whose Jaccard estimate, corrected for chance collisions of registers, lies more
   than ``MARGIN`` below the threshold is dropped: five standard errors of the estimate.
5. The others are confirmed on full sets, brought together by hub; a hub with many members
   is split by salt, its set repeated.  Confirmed links form components.
6. In buckets that still hold several components, each document's own shingles, found in no
   other component of such buckets, are counted.  They bound the similarity of documents of
   different components: those share at most what neither has to its own component.  The
   member with the fewest of its own is the next hub.
7. Members of one bucket that are then still in different components, were not compared yet
   and can reach the threshold by that bound and by the overlap of their bit signatures (an
   upper bound of what two sets share, so it drops no link) are paired, estimated and
   confirmed in the same way.  So every pair that shares a bucket is connected, was compared, or cannot be a link.

With 64 bands of 5 registers, a pair at similarity 0.75 shares no bucket with a chance of
3e-8 and less above; the estimate drops such a pair with a chance of 3e-7.

Null texts, empty texts and texts without words have an empty set: linked with nothing, a
component of their own.  Repeated rows of one id are one document.  Rows with a null id get
null as component and are not kept.  Empty tables give no rows; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, small_batches, table, text_slices, texts
from .components import components
from .shingles import WORDS, mix, shingle_sets

BANDS, ROWS, MANTISSA = 64, 5, 10
REGISTERS = BANDS * ROWS
MARGIN = 0.12
SALT_ROWS = 128
SLICE = 1 << 18  # bytes of text hashed at a time
SIEVE_BITS = 1 << 28  # 32 MB, for 8 million ids and more
SIGNATURE = 1 << 12
BLOCK, TILE = 1024, 256  # members of a part of a bucket; members compared at a time
_rng = np.random.default_rng(20240229)
_MUL = (_rng.integers(0, 2**32, REGISTERS, dtype=np.uint32) | np.uint32(1))[:, None]
_ADD = _rng.integers(0, 2**32, REGISTERS, dtype=np.uint32)[:, None]
_FOLD = _rng.integers(0, 2**63, ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def sketch(hashes: np.ndarray) -> np.ndarray:
    """Registers (uint16) of a set of 64-bit hashes: leading zeros above ``MANTISSA`` bits of what follows the first one."""
    h = (hashes >> np.uint64(32)).astype(np.uint32)
    low = np.full(REGISTERS, 0xFFFFFFFF, np.uint32)
    for at in range(0, len(h), 1024):
        np.minimum(low, (_MUL * h[at : at + 1024] + _ADD).min(axis=1), out=low)
    wide = low.astype(np.uint64)
    zeros = 32 - np.frexp(wide.astype(np.float64))[1]  # 32 for value 0
    rest = (wide << np.minimum(zeros + 1, 63).astype(np.uint64)) & np.uint64(0xFFFFFFFF)
    return ((zeros.astype(np.uint64) << np.uint64(MANTISSA)) | (rest >> np.uint64(32 - MANTISSA))).astype(np.uint16)


def band_keys(registers: np.ndarray) -> np.ndarray:
    """(documents, BANDS) 64-bit bucket keys of (documents, REGISTERS)."""
    r = registers.reshape(-1, BANDS, ROWS).astype(np.uint64) + np.uint64(1)
    return mix((r * _FOLD).sum(axis=2, dtype=np.uint64) + np.arange(BANDS, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)).view(np.int64)


def chance_collision(n: np.ndarray, m: np.ndarray) -> np.ndarray:
    """The chance that registers of unrelated sets of n and m members agree."""
    z = np.arange(33)
    p = lambda k: np.exp(-k[:, None] / 2.0 ** (z + 1)) - np.exp(-k[:, None] / 2.0**z)
    return (p(n.astype(float)) * p(m.astype(float))).sum(axis=1) / 2**MANTISSA


def estimate(a: np.ndarray, b: np.ndarray, n: np.ndarray, m: np.ndarray) -> np.ndarray:
    c = chance_collision(n, m)
    return np.clip(((a == b).mean(axis=1) - c) / (1 - c), 0, 1)


def profiles(docs: DataFrame, words: int) -> DataFrame:
    """(id, n, s, x, sketch): set size, two digests of the set, registers; of all documents."""

    def run(batches):
        for batch in batches:
            for a, b in text_slices(batch, "text", SLICE):
                n, s, x, r = [], [], [], []
                for own in shingle_sets(texts(batch, "text", a, b), words):
                    n.append(len(own))
                    s.append(int(own.sum(dtype=np.uint64).astype(np.int64)))
                    x.append(int(np.bitwise_xor.reduce(mix(own)).astype(np.int64)))
                    r.append(sketch(own).astype("<u2").tobytes() if len(own) else None)
                yield pa.RecordBatch.from_pydict({"id": batch.column("id").slice(a, b - a), "n": pa.array(n, pa.int64()), "s": pa.array(s, pa.int64()), "x": pa.array(x, pa.int64()), "sketch": pa.array(r, pa.binary())})

    return docs.mapInArrow(run, "id long, n long, s long, x long, sketch binary")


def registers_of(column) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), "<u2").reshape(-1, REGISTERS)


def _banded(reps: DataFrame) -> DataFrame:
    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                keys = band_keys(registers_of(part.column("sketch")))
                bands = np.tile(np.arange(BANDS, dtype=np.int32), len(keys))
                yield pa.RecordBatch.from_pydict({"key": pa.array(keys.ravel(), pa.int64()), "band": pa.array(bands), "id": pa.array(np.repeat(np.asarray(part.column("id")), BANDS), pa.int64())})

    return reps.select("id", "sketch").mapInArrow(run, "key long, band int, id long")


def _likely(pairs: DataFrame, reps: DataFrame, least: float) -> DataFrame:
    """Pairs (hub, member) whose estimate does not fall below ``least``."""
    side = lambda k, n: reps.select(F.col("id").alias(k), F.col("n").alias(f"n_{n}"), F.col("sketch").alias(f"s_{n}"))

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 2048):
                p = batch.slice(at, 2048)
                own = estimate(registers_of(p.column("s_h")), registers_of(p.column("s_m")), np.asarray(p.column("n_h")), np.asarray(p.column("n_m")))
                yield p.select(["hub", "member"]).filter(pa.array(own >= least))

    # Sizes alone rule out many: a similarity cannot exceed the ratio of the sizes.
    joined = pairs.join(side("member", "m"), "member").join(side("hub", "h"), "hub")
    fits = joined.where(F.least("n_h", "n_m") * 100 >= F.greatest("n_h", "n_m") * F.lit(int(round((least + MARGIN) * 100))))
    return fits.select("hub", "member", "n_h", "n_m", "s_h", "s_m").mapInArrow(run, "hub long, member long")


def _sieve(ids: DataFrame, slots: int) -> np.ndarray:
    """A bit for each slot that some id hashes to."""
    slot = F.pmod(F.xxhash64("id"), F.lit(slots))
    words = ids.select(slot.alias("slot")).groupBy(F.shiftright("slot", 6).alias("w")).agg(F.bit_or(F.expr("shiftleft(1L, cast(slot & 63 as int))")).alias("v"))
    out = np.zeros(slots // 64, np.int64)
    for batch in words.toLocalIterator():
        out[batch.w] = batch.v
    return out


def _sets_of(ids: DataFrame, docs: DataFrame, words: int) -> DataFrame:
    """(id, own): sorted shingle hashes of the documents in ``ids``, and of a few others.

    Texts of other documents are turned away by a bitmap of the wanted ids, of 16 bits for each and
    ``SIEVE_BITS`` at most; where more ids are wanted than that can tell apart, by a semi-join.
    """
    named = docs.where("id is not null")
    wanted = ids.select("id").distinct()
    slots = max(1 << 12, 1 << (16 * wanted.count()).bit_length())
    if slots <= SIEVE_BITS:
        shared = docs.sparkSession.sparkContext.broadcast(_sieve(wanted, slots).view(np.uint64))
        named = named.withColumn("slot", F.pmod(F.xxhash64("id"), F.lit(slots)))
    else:
        shared, named = None, named.join(wanted, "id", "left_semi")

    def run(batches):
        for batch in batches if shared is None else _sifted(batches, shared.value):
            for a, b in text_slices(batch, "text", SLICE):
                own = [x.astype("<u8").tobytes() for x in shingle_sets(texts(batch, "text", a, b), words)]
                yield pa.RecordBatch.from_pydict({"id": batch.column("id").slice(a, b - a), "own": pa.array(own, pa.binary())})

    return named.mapInArrow(run, "id long, own binary")


def _ends(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.col("hub").alias("id")).unionByName(pairs.select(F.col("member").alias("id")))


def _confirmed(pairs: DataFrame, full: DataFrame, threshold: int) -> DataFrame:
    """Written pairs whose full sets meet the threshold: 100 * |both| >= threshold * |either|."""
    # Rows of one id: any of its rows that sits in a class; ids are unique in a corpus.
    parts = pairs.groupBy("hub").count().select("hub", F.ceil(F.col("count") / SALT_ROWS).cast("int").alias("salts"))
    asked = pairs.join(parts, "hub").select("hub", "member", F.pmod(F.xxhash64("member"), F.col("salts")).cast("int").alias("salt"))
    members = asked.join(full, asked.member == full.id).select("hub", "salt", F.lit(1).alias("role"), "member", "own")
    hubs = parts.join(full, parts.hub == full.id).select("hub", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"), F.lit(0).alias("role"), F.col("hub").alias("member"), "own")

    def compare(batches):
        at, own = None, None
        for whole in batches:
            for batch in (whole.slice(i, 256) for i in range(0, whole.num_rows, 256)):
                hub_col, roles, ids, sets_ = (batch.column(c).to_pylist() for c in ("hub", "role", "member", "own"))
                out_a, out_b = [], []
                for h, role, m, raw in zip(hub_col, roles, ids, sets_, strict=True):
                    s = np.frombuffer(raw, "<u8")
                    if role == 0:
                        at, own = h, s
                    elif at == h:
                        pos = np.searchsorted(own, s)
                        both = int((own[np.minimum(pos, len(own) - 1)] == s).sum()) if len(own) else 0
                        if both and 100 * both >= threshold * (len(own) + len(s) - both):
                            out_a.append(h)
                            out_b.append(m)
                if out_a:
                    yield pa.RecordBatch.from_pydict({"a": pa.array(out_a, pa.int64()), "b": pa.array(out_b, pa.int64())})

    met = hubs.unionByName(members).repartition("hub", "salt").sortWithinPartitions("hub", "salt", "role")
    return materialise(met.mapInArrow(compare, "a long, b long"))


def _mixed(buckets: DataFrame, groups: DataFrame) -> DataFrame:
    """(key, band, id, c): members, with their components, of buckets of three or more that hold several components."""
    named = buckets.join(groups, "id", "left").select("key", "band", "id", F.coalesce("component", "id").alias("c"))
    several = named.groupBy("key").agg(F.min("c").alias("lo"), F.max("c").alias("hi"), F.count("*").alias("m")).where("lo < hi and m > 2").select("key")
    return named.join(several, "key")


def _ordered(a, b, df: DataFrame) -> DataFrame:
    return df.select(F.least(a, b).alias("hub"), F.greatest(a, b).alias("member")).distinct()


def _reachable(threshold: int, n, common, m, common_m):
    """Can two sets of n and m reach the threshold, if only so many of each occur elsewhere at all?"""
    both = F.least(common, common_m)
    return (both * 100 >= (n + m - both) * threshold) & (both > 0)


def _own_shingles(held: DataFrame) -> DataFrame:
    """(id, own): how many of a document's shingles no document of another component of ``held`` has."""

    def run(batches):
        for whole in batches:
            for batch in (whole.slice(i, 256) for i in range(0, whole.num_rows, 256)):
                sets = [np.frombuffer(x, "<i8") for x in batch.column("own").to_pylist()]
                sizes = [len(x) for x in sets]
                yield pa.RecordBatch.from_pydict({"id": pa.array(np.repeat(np.asarray(batch.column("id")), sizes), pa.int64()), "c": pa.array(np.repeat(np.asarray(batch.column("c")), sizes), pa.int64()), "s": pa.array(np.concatenate(sets), pa.int64())})

    owned = held.select("id", "c", "own").mapInArrow(run, "id long, c long, s long")
    once = owned.groupBy("s").agg(F.min("c").alias("c"), F.max("c").alias("top")).where("c = top").select("s")
    return owned.join(once, "s").groupBy("id").agg(F.countDistinct("s").alias("own"))


def _signed(held: DataFrame) -> DataFrame:
    """(id, bits, slack): a bit for each of ``SIGNATURE`` slots that a shingle falls in, and how many shingles share a slot.

    Two sets have at most as many shingles in common as slots, and the smaller slack of the two.
    """

    def run(batches):
        for batch in batches:
            for part in (batch.slice(i, 512) for i in range(0, batch.num_rows, 512)):
                sets = [np.frombuffer(x, "<u8") for x in part.column("own").to_pylist()]
                hit = np.zeros((len(sets), SIGNATURE), np.uint8)
                for at, own in enumerate(sets):
                    hit[at, (own % np.uint64(SIGNATURE)).astype(np.int64)] = 1
                slack = np.array([len(x) for x in sets], np.int64) - hit.sum(axis=1, dtype=np.int64)
                bits = [x.tobytes() for x in np.packbits(hit, axis=1)]
                yield pa.RecordBatch.from_pydict({"id": part.column("id"), "bits": pa.array(bits, pa.binary()), "slack": pa.array(slack)})

    signed = held.select("id", "own").mapInArrow(run, "id long, bits binary, slack long")
    # Ids of several rows get no bound.
    return signed.groupBy("id").agg(F.min_by("bits", "slack").alias("bits"), F.when(F.count("*") == 1, F.min("slack")).otherwise(F.lit(1 << 40)).alias("slack"))


def _groups(batches, keys: list[str]):
    """Runs of rows with equal keys, from sorted batches."""
    parts, at = [], None
    for batch in batches:
        columns = [np.asarray(batch.column(k)) for k in keys]
        change = np.flatnonzero(np.logical_or.reduce([np.diff(c) != 0 for c in columns])) + 1
        edges = [0, *change.tolist(), batch.num_rows]
        for a, b in zip(edges, edges[1:], strict=False):
            if b > a:
                own = tuple(c[a] for c in columns)
                if parts and own != at:
                    yield pa.Table.from_batches(parts)
                    parts = []
                at = own
                parts.append(batch.slice(a, b - a))
    if parts:
        yield pa.Table.from_batches(parts)


def _met(rest: DataFrame, threshold: int) -> DataFrame:
    """Pairs (hub, member) of different components in one bucket that both bounds leave possible.

    A bucket is cut into parts of about ``BLOCK`` members; each two parts meet in a task of their own.
    """
    parts = rest.groupBy("key").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("parts"))
    cut = rest.join(parts, "key").withColumn("part", F.pmod(F.xxhash64("id"), F.col("parts")).cast("int"))
    dealt = cut.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).withColumns({"lo": F.least("part", "other"), "hi": F.greatest("part", "other")})

    def run(batches):
        for group in _groups(batches, ["key", "lo", "hi"]):
            part, ids, c, n, common, slack = (group[k].to_numpy() for k in ("part", "id", "c", "n", "common", "slack"))
            if c.min() == c.max():
                continue
            bits = np.unpackbits(np.frombuffer(b"".join(group["bits"].to_pylist()), np.uint8).reshape(len(ids), -1), axis=1)
            within = group["lo"][0] == group["hi"][0]
            hub, member = [], []
            for i in range(0, len(ids), TILE):
                p = slice(i, i + TILE)
                own = bits[p].astype(np.float32)
                for j in range(i, len(ids), TILE):
                    q = slice(j, j + TILE)
                    slots = (own @ (own if i == j else bits[q].astype(np.float32)).T).astype(np.int64)
                    both = np.minimum(slots + np.minimum.outer(slack[p], slack[q]), np.minimum.outer(common[p], common[q]))
                    fits = (both > 0) & (100 * both >= threshold * (np.add.outer(n[p], n[q]) - both)) & (c[p][:, None] != c[q])
                    if not within:
                        fits &= part[p][:, None] != part[q]
                    x, y = np.nonzero(fits)
                    hub.append(np.minimum(ids[p][x], ids[q][y]))
                    member.append(np.maximum(ids[p][x], ids[q][y]))
            yield pa.RecordBatch.from_pydict({"hub": pa.array(np.concatenate(hub)), "member": pa.array(np.concatenate(member))})

    dealt = dealt.select("key", "lo", "hi", "part", "id", "c", "n", "common", "slack", "bits")
    return dealt.repartition("key", "lo", "hi").sortWithinPartitions("key", "lo", "hi").mapInArrow(run, "hub long, member long").distinct()


def _sifted(batches, sieve: np.ndarray):
    """Batches without rows whose slot is not in the sieve."""
    for batch in batches:
        slot = np.asarray(batch.column("slot"))
        hit = (sieve[slot >> 6] >> (slot & 63).astype(np.uint64)) & np.uint64(1)
        yield batch.filter(pa.array(hit.astype(bool)))


def _grouped(docs: DataFrame, doc_id: str, text: str, words: int, threshold: int) -> DataFrame:
    source = docs.select(F.col(doc_id).cast("long").alias("id"), F.col(text).alias("text"))
    seen = materialise(profiles(source, words))
    classes = materialise(seen.where("n > 0 and id is not null").groupBy("n", "s", "x").agg(F.min("id").alias("rep"), F.count("*").alias("rows")))
    reps = materialise(seen.join(classes.select(F.col("rep").alias("id"), "n", "s", "x"), ["id", "n", "s", "x"], "left_semi").dropDuplicates(["id"]).select("id", "n", "sketch"))
    least = threshold / 100 - MARGIN

    banded = _banded(reps)
    hubs = banded.groupBy("key").agg(F.min("id").alias("hub"), F.max("id").alias("top")).where("hub < top").select("key", "hub")
    buckets = materialise(banded.join(hubs, "key").select("key", "band", "hub", "id"))
    first = materialise(buckets.where("hub <> id").select("hub", F.col("id").alias("member")).distinct())
    likely = materialise(_likely(first, reps, least))
    links = _confirmed(likely, _sets_of(_ends(likely), source, words), threshold)
    groups = components(links)

    # Buckets that hold several components still: what their members have alone bounds what they share.
    mixed = _mixed(buckets, groups)
    ids = materialise(mixed.select("id", "c").distinct())
    held = materialise(_sets_of(ids, source, words).join(ids, "id"))  # every later pair is of these documents
    alone = _own_shingles(held)
    sized = reps.select("id", "n").join(alone, "id", "left").select("id", (F.col("n") - F.coalesce("own", F.lit(0))).alias("common"), "n")
    rest = materialise(mixed.join(sized, "id"))
    central = rest.groupBy("key").agg(F.min_by(F.struct("id", "c", "n", "common"), F.struct(F.col("common") - F.col("n"), "id")).alias("h"))
    outer = rest.join(central.where("h.id is not null"), "key").where("id <> h.id and c <> h.c")
    bounded = outer.where(_reachable(threshold, F.col("n"), F.col("common"), F.col("h.n"), F.col("h.common")))
    second = materialise(_ordered(F.col("id"), F.col("h.id"), bounded).join(first, ["hub", "member"], "left_anti"))
    more = _confirmed(materialise(_likely(second, reps, least)), held.select("id", "own"), threshold)
    if more.limit(1).count():
        links = links.unionByName(more)
        groups = components(links)

    rest = _mixed(buckets, groups).join(sized, "id")  # components only grew, so the bounds hold
    met = _met(rest.join(_signed(held), "id"), threshold)
    pairs = met.join(first, ["hub", "member"], "left_anti").join(second, ["hub", "member"], "left_anti")
    more = _confirmed(materialise(_likely(pairs, reps, least)), held.select("id", "own"), threshold)
    if more.limit(1).count():
        groups = components(links.unionByName(more))

    # Only classes of several rows are looked up by their set; written first, so that a join that must shuffle
    # has plain sides, whose hot keys adaptive execution splits.  All others are named by their own id.
    shared = classes.where("rows > 1").join(groups.select(F.col("id").alias("rep"), "component"), "rep", "left")
    shared = materialise(shared.select("n", "s", "x", F.coalesce("component", "rep").alias("of_class")))
    narrow = seen.select("id", "n", "s", "x")
    out = narrow.where("n > 0").join(shared, ["n", "s", "x"], "left").select("id", "n", "of_class")
    out = out.join(groups.select("id", "component"), "id", "left").select("id", "n", F.coalesce("of_class", "component", "id").alias("component"))
    out = out.unionByName(narrow.where("n = 0").select("id", "n", F.col("id").alias("component")))
    return out.select(F.col("id").alias("doc_id"), F.col("n").alias("n_shingles"), F.when(F.col("id").isNotNull(), F.col("component")).alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(False)))


def near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", words: int = WORDS, threshold: int = 75) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept), one row per document row."""
    with small_batches(docs.sparkSession):
        return _grouped(docs, doc_id, text, words, threshold)


def keep_one(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", words: int = WORDS, threshold: int = 75) -> DataFrame:
    """``docs`` with one document of each group: rows of another id than the group's smallest go, and so do repeated
    rows of one id.  Rows with a null id stay: nothing can name them."""
    found = near_duplicates(docs, doc_id, text, words, threshold)
    gone = found.where("not kept and doc_id is not null").select(F.col("doc_id").alias(doc_id)).distinct()
    named = docs.where(F.col(doc_id).isNotNull()).join(gone, doc_id, "left_anti").select(*docs.columns)
    twice = found.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").limit(1).count()
    if twice:
        named = named.dropDuplicates([doc_id])
    return named.unionByName(docs.where(F.col(doc_id).isNull()))


def op2_hyperminhash_near_duplicates(spark, sf_dir):
    return near_duplicates(table(spark, sf_dir, "documents"))
