"""Operator 3: near-duplicate groups by SuperMinHash signatures, banding and exact verification.

1. Each text gives its set of shingles (54-bit hashes), a digest of the whole set
   and a signature.  Equal sets are one class, represented by its smallest id.
2. Representatives meet in bands of their signatures.  In each bucket every member
   is verified, on full sets, against the bucket's leader: the member that meets
   most others over all its bands.
3. Links give components.  Where a bucket still holds several components among its
   other members, those outside its largest component are compared with all its
   members in blocks: products of presence matrices give all intersections (on 32
   bits, so within ``doubt``, which grows with the sets), and all links that may join
   components are confirmed on full sets.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .graph import components
from .staging import small_batches, stage, unstage
from .textscan import LOWER, SPACE_WORDS, RangeHash, blocks, mix64, trimmed, window_hash, word_bounds

SHINGLE = 5
SLOTS, BAND_ROWS = 128, 4
BLOCK_MEMBERS = 1024
#: Counts on 32-bit elements may be off by so many in small sets (see ``doubt``); pairs that near to the limit are decided on full sets.
DOUBT = 2
#: Distinct shingles that one product of presence matrices covers.
VOCABULARY = 4_096
ELEMENT_BITS = 54
_CHUNK = 32_768


def shingle_sets(block, size: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingles of a block's rows as sorted 54-bit values, and each row's offsets."""
    data = LOWER[block.data]
    begin, end = word_bounds(data, SPACE_WORDS)
    row = block.row_of(begin)
    words = RangeHash(data)(begin, end)
    h = window_hash(words, size)
    at = np.flatnonzero(row[size - 1 :] == row[: len(h)]) if len(h) else np.zeros(0, np.int64)
    rows, values = [row[at]], [h[at]]
    count = np.bincount(row, minlength=block.n)
    first = np.searchsorted(row, np.arange(block.n))
    for n in range(1, size):
        short = np.flatnonzero(count == n)
        if len(short):
            v = np.zeros(len(short), dtype=np.uint64)
            for j in range(n):
                v = mix64(v * np.uint64(0xC2B2AE3D27D4EB4F) + words[first[short] + j] + np.uint64(n))
            rows.append(short)
            values.append(v)
    shift = np.uint64(ELEMENT_BITS)
    keys = (np.concatenate(rows).astype(np.uint64) << shift) | (np.concatenate(values) >> np.uint64(64 - ELEMENT_BITS))
    keys.sort()
    if len(keys):
        keys = keys[np.concatenate([[True], keys[1:] != keys[:-1]])]
    offsets = np.searchsorted(keys, np.arange(block.n + 1, dtype=np.uint64) << shift) if block.n < 1024 else np.append(np.searchsorted(keys, np.arange(block.n, dtype=np.uint64) << shift), len(keys))
    return keys & np.uint64((1 << ELEMENT_BITS) - 1), offsets


def super_minhash(elements: np.ndarray, offsets: np.ndarray, slots: int = SLOTS) -> np.ndarray:
    """Signatures (rows x slots); a value is level << 32 | random, the least over the row's elements.

    Each element walks a random permutation of the slots; at step j it offers a
    value in [j, j + 1) to its j-th slot.  Steps run level by level over all rows:
    a row stops as soon as all its slots hold values below the next level.
    Rows without elements keep the largest value everywhere.
    """
    n = len(offsets) - 1
    sig = np.full((n, slots), np.iinfo(np.uint64).max, dtype=np.uint64)
    if not len(elements):
        return sig
    row = np.repeat(np.arange(n), np.diff(offsets))

    def draw(x: np.ndarray, level: int) -> tuple[np.ndarray, np.ndarray]:
        s = mix64(x * np.uint64(0x9FB21C651E98DF25) + np.uint64(level + 1))
        return (np.uint64(level) << np.uint64(32)) | (s & np.uint64(0xFFFFFFFF)), level + (((s >> np.uint64(32)) * np.uint64(slots - level)) >> np.uint64(32)).astype(np.int64)

    value, slot = draw(elements, 0)
    np.minimum.at(sig.ravel(), row * slots + slot, value)
    filled = np.diff(offsets) == 0
    filled |= (sig >> np.uint64(32)).max(axis=1) < 1
    todo = np.flatnonzero(~filled)
    lo = 0
    while lo < len(todo):
        # As many unfinished rows as keep the permutations small.
        sizes = np.cumsum(offsets[todo[lo:] + 1] - offsets[todo[lo:]])
        hi = lo + max(1, int(np.searchsorted(sizes, _CHUNK, side="right")))
        rows = todo[lo:hi]
        lo = hi
        idx = np.concatenate([np.arange(offsets[r], offsets[r + 1]) for r in rows])
        x, r, s0 = elements[idx], row[idx], slot[idx]
        perm = np.tile(np.arange(slots, dtype=np.int16), (len(x), 1))
        k = np.arange(len(x))
        perm[k, s0], perm[k, 0] = perm[k, 0], s0
        for level in range(1, slots):
            open_row = np.zeros(n, dtype=bool)
            open_row[rows] = (sig[rows] >> np.uint64(32)).max(axis=1) >= level
            live = open_row[r]
            if not live.all():
                x, r, perm = x[live], r[live], perm[live]
                k = np.arange(len(x))
            if not len(x):
                break
            v, at = draw(x, level)
            chosen = perm[k, at]
            perm[k, at] = perm[:, level]
            perm[:, level] = chosen
            np.minimum.at(sig.ravel(), r * slots + chosen, v)
    return sig


def band_keys(sig: np.ndarray, rows: int = BAND_ROWS) -> np.ndarray:
    """One 64-bit key for each band of a signature."""
    n, slots = sig.shape
    parts = sig.reshape(n, slots // rows, rows)
    h = np.broadcast_to(np.arange(slots // rows, dtype=np.uint64) + np.uint64(1), parts.shape[:2]).copy()
    for j in range(rows):
        h = mix64(h * np.uint64(0xC2B2AE3D27D4EB4F) + parts[:, :, j])
    return h.view(np.int64)


def document_features(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, digest of the set and band keys; the last two null for empty sets."""

    def run(batches):
        for batch in batches:
            for block in blocks(batch.column(1)):
                elements, offsets = shingle_sets(block)
                sig = super_minhash(elements, offsets)
                keys = band_keys(sig)
                sizes = np.diff(offsets)
                some = sizes > 0
                digest = _digests(elements, offsets)
                bands = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(np.where(some, keys.shape[1], 0))]).astype(np.int32)), pa.array(keys[some].ravel()), mask=pa.array(~some))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(block.lo, block.n), pa.array(sizes.astype(np.int64)), pa.array(digest, type=pa.binary()), bands],
                    names=["doc_id", "n_shingles", "digest", "bands"],
                )

    return docs.select("doc_id", "text").mapInArrow(trimmed(run), f"doc_id {dict(docs.dtypes)['doc_id']}, n_shingles bigint, digest binary, bands array<bigint>")


def _digests(elements: np.ndarray, offsets: np.ndarray) -> list[bytes | None]:
    """A digest of each row's set, None for an empty one."""
    import xxhash

    return [xxhash.xxh3_128_digest(elements[a:b].tobytes()) if b > a else None for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist())]


def _sets(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """digest and sorted shingles (8 bytes each) of the texts of the given ids."""

    def run(batches):
        for batch in batches:
            for block in blocks(batch.column(0)):
                elements, offsets = shingle_sets(block)
                made = pa.array(_digests(elements, offsets), type=pa.binary())
                yield pa.RecordBatch.from_arrays([made, pa.array([elements[offsets[k] : offsets[k + 1]].tobytes() for k in range(block.n)], type=pa.binary())], names=["digest", "elements"])

    own = docs.join(ids.select(F.col("id").alias("doc_id")).hint("merge"), "doc_id", "left_semi").select("text")  # merged at every size
    return own.mapInArrow(trimmed(run), "digest binary, elements binary").where("digest is not null")


def _verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Ids (a, b) of pairs (a, b, da, db) whose sets, named by digest, have 100 * intersection >= percent * union."""
    kind = dict(pairs.dtypes)["a"]

    def run(batches):
        for batch in batches:
            left, right = (as_sets(batch.column(i)) for i in (2, 3))
            ok = []
            for x, y in zip(left, right):
                both = np.concatenate([x, y])
                both.sort(kind="stable")
                common = int((both[1:] == both[:-1]).sum())
                ok.append(100 * common >= percent * (len(both) - common))
            mask = pa.array(ok, type=pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(i).filter(mask) for i in (0, 1)], names=["a", "b"])

    def as_sets(column):
        return [np.frombuffer(b.as_buffer(), dtype=np.uint64) for b in column]

    joined = pairs.join(sets.select(F.col("digest").alias("da"), F.col("elements").alias("ea")).hint("merge"), "da").join(sets.select(F.col("digest").alias("db"), F.col("elements").alias("eb")).hint("merge"), "db")
    return joined.select("a", "b", "ea", "eb").mapInArrow(trimmed(run), f"a {kind}, b {kind}")


def _pair(left: str, right: str, left_digest: str, right_digest: str) -> list:
    """Columns a, b, da, db of a pair, the smaller id first."""
    first = F.col(left) < F.col(right)
    return [F.least(left, right).alias("a"), F.greatest(left, right).alias("b"), F.when(first, F.col(left_digest)).otherwise(F.col(right_digest)).alias("da"), F.when(first, F.col(right_digest)).otherwise(F.col(left_digest)).alias("db")]


def _fits(a: str, b: str, percent: int):
    """Sizes that allow the similarity."""
    return 100 * F.least(a, b) >= percent * F.greatest(a, b)


def overlaps(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """Sizes of all intersections of two lists of sets (sorted arrays)."""
    out = np.zeros((len(left), len(right)), dtype=np.float32)
    words = np.unique(np.concatenate(left)) if left else np.zeros(0, np.uint32)
    row_l, at_l = np.repeat(np.arange(len(left)), [len(x) for x in left]), np.searchsorted(words, np.concatenate(left))
    flat = np.concatenate(right)
    at_r = np.searchsorted(words, flat)
    at_r[at_r == len(words)] = 0
    known = words[at_r] == flat
    row_r, at_r = np.repeat(np.arange(len(right)), [len(x) for x in right])[known], at_r[known]
    for lo in range(0, len(words), VOCABULARY):
        width = min(VOCABULARY, len(words) - lo)
        parts = []
        for n, row, at in ((len(left), row_l, at_l), (len(right), row_r, at_r)):
            m = np.zeros((n, width), dtype=np.float32)
            own = (at >= lo) & (at < lo + width)
            m[row[own], at[own] - lo] = 1
            parts.append(m)
        out += parts[0] @ parts[1].T
    return out


def doubt(n: np.ndarray, m: np.ndarray) -> np.ndarray:
    """How far an intersection counted on 32-bit elements may be off, for sets of n and of m elements.

    Some n * m / 2**32 values fall together by chance; the count strays further than
    this from the true one with probability below 1e-9.
    """
    chance = n.astype(np.float64) * m / 2.0**32
    return DOUBT + 2 * chance + 16 * np.sqrt(chance)


def joining_links(asks: np.ndarray, comp: np.ndarray, n: np.ndarray, sets: list[np.ndarray], percent: int) -> list[tuple[int, int]]:
    """Pairs (asking row, other row) that join components: certain links as a spanning forest, doubtful ones all."""
    ask, rest = np.flatnonzero(asks), np.flatnonzero(~asks)
    if not len(ask) or not len(rest):
        return []
    common = overlaps([sets[i] for i in ask], [sets[i] for i in rest])
    union = n[ask][:, None] + n[rest][None, :] - common
    apart = comp[ask][:, None] != comp[rest][None, :]
    off = doubt(n[ask][:, None], n[rest][None, :])
    sure = apart & (100 * (common - off) >= percent * (union + off))
    maybe = apart & ~sure & (100 * (common + off) >= percent * (union - off))
    out = [(int(ask[i]), int(rest[j])) for i, j in zip(*np.nonzero(maybe))]
    root = comp.copy()
    for i in np.flatnonzero(sure.any(axis=1)):
        others = rest[sure[i]]
        _, first = np.unique(root[others], return_index=True)
        for j in others[first]:
            if root[j] != root[ask[i]]:
                root[root == root[j]] = root[ask[i]]
                out.append((int(ask[i]), int(j)))
    return out


def _residual_pairs(members: DataFrame, leaders: DataFrame, labels: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs of different components that share a bucket, neither its leader, and join components if confirmed.

    Members are dealt by size class (a class spans the sizes that may be linked, so only
    neighbouring classes are compared) and, within it, in blocks.
    """
    kind = dict(members.dtypes)["id"]
    own = members.join(leaders.hint("merge"), "key").where("id <> leader").select("key", "id", "n", "digest")
    level = F.floor(F.log(F.col("n").cast("double")) / float(np.log(100 / percent))).cast("int")
    named = own.join(labels.select("id", "component"), "id", "left").withColumns({"component": F.coalesce("component", "id"), "level": level})
    per = named.groupBy("key", "component").agg(F.count(F.lit(1)).alias("k"))
    mixed = per.groupBy("key").agg(F.count(F.lit(1)).alias("kinds"), F.sum("k").alias("all"), F.max(F.struct("k", "component")).alias("most")).where("kinds > 1")
    mixed = stage(mixed.select("key", F.col("most.component").alias("main")), "op3")  # so that the joins below read plain shuffles, which Spark can split at a hot bucket
    # Askers look at their own size class and its neighbours; both sides of a class are cut into blocks.
    blocked = F.ceil(F.count(F.lit(1)) / BLOCK_MEMBERS).cast("int")
    left = named.join(mixed.hint("merge"), "key")
    near = F.explode(F.array(*[F.col("level") + k for k in (-1, 0, 1)]))
    asked = left.where(F.col("component") != F.col("main")).select("key", near.alias("level")).groupBy("key", "level").agg(blocked.alias("nr"))
    classes = stage(left.groupBy("key", "level").agg(blocked.alias("na")).join(asked, ["key", "level"]), "op3")

    def shorten(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([np.unique(np.frombuffer(b.as_buffer(), dtype=np.uint64).astype(np.uint32)).tobytes() for b in batch.column(1)], type=pa.binary())], names=["digest", "words"])

    rows = left.join(sets.mapInArrow(shorten, "digest binary, words binary"), "digest")
    spread = F.xxhash64("id")
    columns = ["key", "level", "rb", "ab", "asks", "id", "component", "n", "digest", "words"]
    everyone = rows.join(classes, ["key", "level"]).withColumns({"rb": F.explode(F.sequence(F.lit(0), F.col("nr") - 1)), "ab": F.pmod(spread, F.col("na")).cast("int"), "asks": F.lit(False)}).select(columns)
    asking = rows.where(F.col("component") != F.col("main")).withColumn("level", near).join(classes, ["key", "level"])
    askers = asking.withColumns({"rb": F.pmod(spread, F.col("nr")).cast("int"), "ab": F.explode(F.sequence(F.lit(0), F.col("na") - 1)), "asks": F.lit(True)}).select(columns)

    def compare(table: pa.Table) -> pa.Table:
        ids, digests = table.column("id").to_pylist(), table.column("digest").to_pylist()
        comp = np.unique(table.column("component").to_numpy(), return_inverse=True)[1]
        words = [np.frombuffer(x, dtype=np.uint32) for x in table.column("words").to_pylist()]
        found = joining_links(table.column("asks").to_numpy().astype(bool), comp, table.column("n").to_numpy(), words, percent)
        pairs = {(ids[i], ids[j], digests[i], digests[j]) if ids[i] < ids[j] else (ids[j], ids[i], digests[j], digests[i]) for i, j in found}
        kinds = [table.column("id").type] * 2 + [pa.binary()] * 2
        return pa.table({c: pa.array([p[k] for p in pairs], type=kinds[k]) for k, c in enumerate(("a", "b", "da", "db"))})

    out = stage(everyone.unionByName(askers).groupBy("key", "level", "rb", "ab").applyInArrow(compare, f"a {kind}, b {kind}, da binary, db binary").distinct(), "op3")
    unstage(mixed, classes)
    return out


def near_duplicates(docs: DataFrame, percent: int = 85, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id and kept for every row; other columns are not looked at.

    Texts without words (null, empty, blank) have no set and are linked with nothing, as are rows with a
    null id (their component is null, they are kept).  Rows that share an id share
    a component, whatever their texts; repeated rows each come back.  An empty table gives no row.
    Linking is exact on the sets of 54-bit shingle hashes; candidates
    are found with probability 1 - (1 - 0.85**4)**32, that is all but one in 10**10.  A
    text of any length gives its whole set, at some eighty bytes of memory a byte of text.
    """
    with small_batches(docs.sparkSession):
        return _near_duplicates(docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")), percent)


def _near_duplicates(table: DataFrame, percent: int) -> DataFrame:
    """All kernels run in here; what is returned is joins of written tables."""
    features = stage(document_features(table), "op3")
    known = features.where("digest is not null and doc_id is not null")
    classes = stage(known.groupBy("digest").agg(F.min(F.struct("doc_id", "n_shingles", "bands")).alias("m")).select("digest", F.col("m.doc_id").alias("rep"), F.col("m.n_shingles").alias("n"), "m.bands"), "op3")
    banded = classes.select(F.explode("bands").alias("key"), F.col("rep").alias("id"), "n", "digest")
    shared = banded.groupBy("key").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
    members = stage(banded.join(shared.hint("merge"), "key"), "op3")
    central = members.groupBy("digest").agg(F.sum("size").alias("met"))
    top = members.join(central.hint("merge"), "digest").groupBy("key").agg(F.max(F.struct("met", "id", "n", "digest")).alias("top"))
    leaders = stage(top.select("key", F.col("top.id").alias("leader"), F.col("top.n").alias("leader_n"), F.col("top.digest").alias("leader_digest")), "op3")
    pairs = stage(members.join(leaders.hint("merge"), "key").where("id <> leader").where(_fits("n", "leader_n", percent)).select(_pair("id", "leader", "digest", "leader_digest")).distinct(), "op3")
    # Only documents that are in a bucket with another need their full sets.
    sets = stage(_sets(table, members.select("id").distinct()).dropDuplicates(["digest"]), "op3")
    links = stage(_verified(pairs, sets, percent).unionByName(_of_one_id(known, classes)), "op3")
    labels = components(links)
    more = _residual_pairs(members, leaders, labels, sets, percent)
    if not more.isEmpty():
        extra = stage(_verified(more, sets, percent), "op3")
        if not extra.isEmpty():
            labels = components(links.unionByName(extra))
    member_of = known.select("doc_id", "digest").join(classes.select("digest", "rep"), "digest")
    named = member_of.join(labels.select(F.col("id").alias("rep"), "component"), "rep", "left").groupBy("doc_id").agg(F.min(F.coalesce("component", "rep")).alias("component"))
    out = features.select("doc_id", "n_shingles").join(named, "doc_id", "left").withColumn("component_id", F.coalesce("component", "doc_id"))
    unstage(members, leaders, pairs, sets, more)  # what the result reads stays
    return out.select("doc_id", "n_shingles", "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept"))


def _of_one_id(known: DataFrame, classes: DataFrame) -> DataFrame:
    """Links (a, b) between the classes that rows of one id belong to."""
    again = known.groupBy("doc_id").agg(F.count(F.lit(1)).alias("k")).where("k > 1").select("doc_id")
    reps = known.select("doc_id", "digest").join(again, "doc_id", "left_semi").join(classes.select("digest", "rep"), "digest").select("doc_id", "rep").distinct()
    least = reps.groupBy("doc_id").agg(F.min("rep").alias("a"))
    return reps.join(least, "doc_id").where("rep <> a").select("a", F.col("rep").alias("b"))
