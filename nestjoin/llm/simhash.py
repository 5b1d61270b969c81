"""SimHash near-duplicates by bit-sliced comparison.

Equal fingerprints form classes first, so copies are never paired. Class representatives meet in tables: the 64 bits are cut
into radius + 2 blocks, of which two stay equal within the radius, so a table for each two blocks finds every link. What shares
a key is compared bit-sliced: bit planes are stored vertically (one word holds a bit of 64 members), carry-save
counters add one plane to all distances at once, and a block is abandoned when all of its distances exceed the radius.
A block gives a spanning forest of its links, never all pairs; a distributed star contraction joins these to components.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestjoin.llm.common import cut, map_arrow, map_texts

#: Rows that share a key and are compared in one task; larger groups are dealt on by finer keys.
HOT = 1 << 15
#: Members of a block that is compared at once.
BLOCK = 1024


def fingerprint(text: str, width: int = 3, seed: int = 42) -> int:
    """64-bit SimHash of the text's word shingles as signed integer; 0 without words."""
    import xxhash

    w = text.encode().lower().split()
    if not w:
        return 0
    pieces = map(b" ".join, zip(*[w[i:] for i in range(width)], strict=False)) if len(w) >= width else [b" ".join(w)]
    digest = xxhash.xxh64_intdigest
    h = np.array([digest(x, seed) for x in pieces], np.uint64)
    if len(h) == 1:
        return int(h.view(np.int64)[0])
    bits = np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    return int(np.packbits(np.add.reduce(bits, axis=0, dtype=np.uint32) * 2 > len(h), bitorder="little").view(np.int64)[0])


def fingerprints(df: DataFrame, width: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fp) of every row, a narrow map; null and empty texts have the fingerprint 0."""
    return map_texts(df, id_col, text_col, lambda: lambda texts: [[fingerprint(t, width) for t in texts]], [T.StructField("fp", T.LongType())])


#: MinHash signs of a text (one byte each) and pairs of them that are the bands of the similarity mode.
SIGNS, BANDS = 64, 12
#: Bytes of shingle sets of one candidate component that a task holds twice at most; larger ones are dealt into chunks.
SET_BYTES = 32 << 20
_MULTIPLY = np.array([(0x9E3779B97F4A7C15 * (2 * k + 3) ^ (k << 40)) & (2**64 - 1) | 1 for k in range(SIGNS)], np.uint64)


def shingles(text: str, width: int) -> np.ndarray:
    """Distinct hashes of the word shingles in order (of the whole sequence if shorter; of one empty shingle if none)."""
    import xxhash

    w = text.encode().lower().split()
    pieces = map(b" ".join, zip(*[w[i:] for i in range(width)], strict=False)) if len(w) >= width else [b" ".join(w)]
    digest = xxhash.xxh64_intdigest
    return np.unique(np.array([digest(x, 42) for x in pieces], np.uint64))


def set_key(h: np.ndarray) -> int:
    """Hash of a set of shingles as signed integer: texts of equal sets share it, whatever they repeat."""
    import xxhash

    return int(np.uint64(xxhash.xxh64_intdigest(h.tobytes(), 42)).view(np.int64))


def sketch(text: str, width: int) -> tuple[int, int, list[int], bytes]:
    """Key, fingerprint, band keys and MinHash signs of the set of word shingles."""
    h = shingles(text, width)
    least = np.full(SIGNS, ~np.uint64(0))
    with np.errstate(over="ignore"):
        for a in range(0, len(h), 4096):
            x = h[a : a + 4096, None] * _MULTIPLY
            least = np.minimum(least, (x ^ (x >> np.uint64(31))).min(axis=0))
        bands = (least[: 2 * BANDS : 2] * np.uint64(31) ^ least[1 : 2 * BANDS : 2] * np.uint64(0x9E3779B97F4A7C15)).view(np.int64)
    bits = np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    fp = int(np.packbits(np.add.reduce(bits, axis=0, dtype=np.uint32) * 2 > len(h), bitorder="little").view(np.int64)[0])
    return set_key(h), fp, bands.tolist(), (least >> np.uint64(20)).astype(np.uint8).tobytes()


# --- bit-sliced comparison -------------------------------------------------------------------------------------------


def planes_of(fps: np.ndarray) -> np.ndarray:
    """(64, words): bit b of 64 members a word; the last word is padded with the first member."""
    padded = np.concatenate([fps, np.repeat(fps[:1], -len(fps) % 64)])
    bits = np.unpackbits(padded.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    return np.ascontiguousarray(np.packbits(bits.T, axis=1, bitorder="little")).view(np.uint64)


def within(queries: np.ndarray, members: np.ndarray, radius: int) -> np.ndarray:
    """Boolean (queries, members): distance at most `radius`."""
    planes, digits = planes_of(members), max(1, (radius + 1).bit_length())
    shape = (len(queries), planes.shape[1])
    counter, over = [np.zeros(shape, np.uint64) for _ in range(digits)], np.zeros(shape, np.uint64)
    # counters start so that they overflow exactly when the distance exceeds the radius
    start = (1 << digits) - 1 - radius
    for k in range(digits):
        if start >> k & 1:
            counter[k][:] = ~np.uint64(0)
    flip = (((queries[:, None] >> np.arange(64, dtype=np.uint64)) & np.uint64(1)).astype(bool)).T
    alive = np.arange(len(queries))
    for b in range(64):
        carry = planes[b][None, :] ^ np.where(flip[b][alive], ~np.uint64(0), np.uint64(0))[:, None]
        for c in counter:
            old = c & carry
            c ^= carry
            carry = old
        over |= carry
        if b % 8 == 7 and b < 63:
            live = ~(over == ~np.uint64(0)).all(axis=1)
            if not live.any():
                return np.zeros((len(queries), len(members)), bool)
            if live.sum() < 0.7 * len(live):  # queries whose blocks all exceed the radius are abandoned
                alive, over, counter = alive[live], over[live], [c[live] for c in counter]
    out = np.zeros((len(queries), len(members)), bool)
    out[alive] = ~np.unpackbits(over.view(np.uint8), axis=1, bitorder="little")[:, : len(members)].astype(bool)
    return out


def forest(fps: np.ndarray, radius: int, group: np.ndarray | None = None, signs: np.ndarray | None = None, share: float = 0.0) -> list[tuple[int, int]]:
    """Edges (member, root) of a spanning forest of the links among `fps`, compared block by block.

    With `group` and `signs`, links join members of one group only, whose MinHash signs agree in `share` of places.
    """
    root = np.arange(len(fps))

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return int(i)

    for a in range(0, len(fps), BLOCK):
        for b in range(a, len(fps), BLOCK):
            hit = within(fps[a : a + BLOCK], fps[b : b + BLOCK], radius)
            if a == b:
                hit = np.triu(hit, 1)
            if group is not None:
                hit &= group[a : a + BLOCK, None] == group[None, b : b + BLOCK]
            for i in np.flatnonzero(hit.any(axis=1)):
                r = find(a + int(i))
                js = b + np.flatnonzero(hit[i])
                if signs is not None:
                    js = js[(signs[js] == signs[a + int(i)]).mean(axis=1) >= share]
                for j in np.unique(root[js]):
                    s = find(int(j))
                    if s != r:
                        root[max(r, s)] = min(r, s)
                        r = min(r, s)
    return [(i, find(i)) for i in range(len(fps)) if find(i) != i]


def tables(radius: int) -> list[list[tuple[int, int]]]:
    """(first bit, bits) of the two blocks that make the key of each table."""
    cuts = [64 * i // (radius + 2) for i in range(radius + 3)]
    return [[(cuts[i], cuts[i + 1] - cuts[i]) for i in two] for two in combinations(range(radius + 2), 2)]


def key(parts: list[tuple[int, int]]):
    """The bits of `parts` as one column."""
    out = F.lit(0).cast("long")
    for first, bits in parts:
        out = F.shiftleft(out, bits).bitwiseOR(F.shiftrightunsigned("fp", first).bitwiseAND(F.lit((1 << bits) - 1)))
    return out


def links(classes: DataFrame, radius: int = 2) -> DataFrame:
    """(u, v) with u > v: a forest that connects what `classes` (fp, rep; fp unique) links within the radius.

    Hot keys are dealt on by the rest of their bits, cut into radius + 1 parts of which one stays equal: exact too, and
    a group is then at most what those bits leave free.
    """
    full = tables(radius)
    keyed = classes.select("fp", "rep", F.posexplode(F.array(*[key(p) for p in full])).alias("t", "k"))
    hot = keyed.groupBy("t", "k").agg(F.count("*").alias("n")).where(F.col("n") > HOT).select("t", "k")
    finer = []
    for i, used in enumerate(full):
        rest = [b for b in range(64) if not any(f <= b < f + n for f, n in used)]
        cuts = [len(rest) * j // (radius + 1) for j in range(radius + 2)]
        finer.append(F.when(F.col("t") == i, F.array(*[key([(b, 1) for b in rest[cuts[j] : cuts[j + 1]]]) for j in range(radius + 1)])))
    warm = keyed.join(hot, ["t", "k"], "left_anti").select("t", "k", F.lit(-1).alias("t2"), F.lit(0).cast("long").alias("k2"), "fp", "rep")
    dealt = keyed.join(hot, ["t", "k"], "left_semi").select("t", "k", F.posexplode(F.coalesce(*finer)).alias("t2", "k2"), "fp", "rep")
    return compared(warm.unionByName(dealt), radius)


def banded_links(classes: DataFrame, radius: int, share: float) -> DataFrame:
    """As `links`, for `classes` (fp, rep, bands, signs): members of a band are compared, by distance and by MinHash signs.

    A hot band is dealt into chunks of about HOT rows, and each pair of chunks is a group: exact, in many tasks.
    """
    keyed = classes.select("fp", "rep", "signs", F.posexplode("bands").alias("t", "k"))
    hot = keyed.groupBy("t", "k").agg(F.ceil(F.count("*") / HOT).alias("chunks")).where("chunks > 1")
    warm = keyed.join(hot, ["t", "k"], "left_anti").select("t", "k", F.lit(0).alias("t2"), F.lit(0).cast("long").alias("k2"), "fp", "rep", "signs")
    dealt = keyed.join(hot, ["t", "k"]).withColumn("own", F.pmod(F.xxhash64("rep"), F.col("chunks"))).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("chunks") - 1)))
    dealt = dealt.select("t", "k", F.least("own", "other").cast("int").alias("t2"), F.greatest("own", "other").alias("k2"), "fp", "rep", "signs")
    return compared(warm.unionByName(dealt), radius, share)


def compared(keyed: DataFrame, radius: int, share: float | None = None) -> DataFrame:
    """Spanning forests of the links in groups of equal (t, k, t2, k2), as edges (u, v)."""
    grouped = keyed.repartition("t", "k", "t2", "k2").sortWithinPartitions("t", "k", "t2", "k2", "fp")

    def work(batches):
        held: list[np.ndarray] = []

        def edges(ks, fps, reps, signs=None):
            """Groups are packed into blocks; without signs any pair within the radius is a link, whatever key it shares."""
            if not len(fps):
                return
            new = np.flatnonzero(np.r_[True, (ks[1:] != ks[:-1]).any(axis=1)])
            size = np.diff(np.r_[new, len(fps)])
            at = 0
            while at < len(new):
                if size[at] == 1:
                    at += 1
                    continue
                take, n, to = [], 0, at
                while to < len(new) and (n == 0 or n + size[to] <= BLOCK):
                    if size[to] > 1:
                        take.append(np.arange(new[to], new[to] + size[to]))
                        n += size[to]
                    to += 1
                at, rows = to, np.concatenate(take)
                if share is None:
                    u, first = np.unique(fps[rows], return_index=True)
                    found = forest(u, radius)
                else:
                    first = np.arange(len(rows))
                    found = forest(fps[rows], radius, np.repeat(np.arange(len(take)), [len(x) for x in take]), signs[rows], share)
                if found:
                    r = reps[rows][first]
                    p, q = r[[i for i, _ in found]], r[[j for _, j in found]]
                    yield pa.RecordBatch.from_arrays([pa.array(np.maximum(p, q)), pa.array(np.minimum(p, q))], names=["u", "v"])

        for batch in batches:
            if not batch.num_rows:
                continue
            ks = np.stack([batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in range(4)], axis=1)
            rest = [batch.column(4).to_numpy(zero_copy_only=False).view(np.uint64), batch.column(5).to_numpy(zero_copy_only=False)]
            if share is not None:
                rest.append(np.frombuffer(b"".join(batch.column(6).to_pylist()), np.uint8).reshape(-1, SIGNS))
            arrays = [ks, *rest]
            if held:
                arrays = [np.concatenate([x, y]) for x, y in zip(held, arrays, strict=True)]
            ks = arrays[0]
            last = len(ks) - int(np.argmax((ks[::-1] != ks[-1]).any(axis=1))) if (ks != ks[-1]).any() else 0
            yield from edges(*(x[:last] for x in arrays))
            held = [x[last:] for x in arrays]
        if held:
            yield from edges(*held)

    return map_arrow(grouped, work, T.StructType([T.StructField("u", T.LongType()), T.StructField("v", T.LongType())]))


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(node, root): the smallest node that each node of `edges` (u, v) reaches, for nodes that reach a smaller one.

    Alternates large-star and small-star steps until nothing changes; every round is cut with a checkpoint.
    """
    edges = cut(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u <> v").distinct())
    seal = lambda e: tuple(e.agg(F.count("*"), F.sum(F.xxhash64("u", "v") % 1_000_003)).first())
    before = seal(edges)
    for _ in range(most_rounds):
        if not before[0]:
            break
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        last, edges = edges, cut(small)
        now = seal(edges)
        if now == before and edges.join(last, ["u", "v"], "left_anti").isEmpty():  # equal counts and no new edge: nothing changed
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))


def near_duplicates(df: DataFrame, width: int = 3, radius: int = 2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fingerprint, component_id) of every row; ids are integers.

    Fingerprints link at `radius` or fewer differing bits; component_id is the smallest id reachable. Null and empty
    texts share fingerprint zero. A row with a null id gets its fingerprint's component, null if no row with that
    fingerprint has an id (such fingerprints link nothing). Repeated rows are kept. An empty table gives an empty result.
    """
    got = cut(fingerprints(df, width, id_col, text_col).select(F.col(id_col).cast("long").alias("id"), "fp"))
    classes = cut(got.groupBy("fp").agg(F.min("id").alias("rep")))
    roots = components(links(classes.where("rep is not null"), radius))
    named = classes.join(roots, F.col("rep") == F.col("node"), "left").select("fp", F.coalesce("root", "rep").alias("component_id"))
    return got.join(named, "fp").select(F.col("id").alias(id_col), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def exact_forest(sets: list[np.ndarray], least: float) -> list[tuple[int, int]]:
    """Edges of a spanning forest of the pairs of `sets` (distinct hashes) whose Jaccard similarity is at least `least`.

    Pairs that are connected already aren't compared, nor are those whose sizes alone rule the similarity out.
    """
    size = np.array([len(x) for x in sets])
    _, flat = np.unique(np.concatenate(sets), return_inverse=True)
    ids = np.split(flat, np.cumsum(size)[:-1])
    label, mark, out = np.arange(len(sets)), np.zeros(int(flat.max()) + 1, bool), []
    for i in range(len(sets) - 1):
        js = i + 1 + np.flatnonzero((label[i + 1 :] != label[i]) & (np.minimum(size[i + 1 :], size[i]) >= least * np.maximum(size[i + 1 :], size[i]) - 1e-6))
        if not len(js):
            continue
        mark[ids[i]] = True
        for j in js.tolist():
            if label[j] != label[i]:
                both = int(np.count_nonzero(mark[ids[j]]))
                if both / (size[i] + size[j] - both) >= least:
                    label[label == label[j]] = label[i]
                    out.append((i, j))
        mark[ids[i]] = False
    return out


def verified_links(sets: DataFrame, least: float) -> DataFrame:
    """Edges (u, v) of keys that connect what `sets` (root, key, data: the shingle hashes) links at Jaccard `least` within a root.

    A root with many bytes is dealt into chunks, and each pair of chunks is a group: exact, in many tasks.
    """
    large = sets.groupBy("root").agg(F.ceil(F.sum(F.length("data")) / SET_BYTES).alias("chunks")).where("chunks > 1")
    warm = sets.join(large, "root", "left_anti").select("root", F.lit(0).cast("long").alias("c"), F.lit(0).cast("long").alias("d"), "key", "data")
    dealt = sets.join(large, "root").withColumn("own", F.pmod(F.xxhash64("key"), F.col("chunks"))).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("chunks") - 1)))
    grouped = warm.unionByName(dealt.select("root", F.least("own", "other").alias("c"), F.greatest("own", "other").alias("d"), "key", "data"))

    def work(batches):
        at, keys, held = None, [], []

        def edges():
            return [(max(keys[i], keys[j]), min(keys[i], keys[j])) for i, j in exact_forest(held, least)] if len(held) > 1 else []

        for batch in batches:
            found = []
            for root, c, d, k, data in zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True):
                if (root, c, d) != at:
                    found += edges()
                    at, keys, held = (root, c, d), [], []
                keys.append(k)
                held.append(np.frombuffer(data, np.uint64))
            if found:
                yield pa.RecordBatch.from_arrays([pa.array([e[i] for e in found], pa.int64()) for i in (0, 1)], names=["u", "v"])
        found = edges()
        if found:
            yield pa.RecordBatch.from_arrays([pa.array([e[i] for e in found], pa.int64()) for i in (0, 1)], names=["u", "v"])

    ordered = grouped.repartition("root", "c", "d").sortWithinPartitions("root", "c", "d", "key")
    return map_arrow(ordered, work, T.StructType([T.StructField("u", T.LongType()), T.StructField("v", T.LongType())]))


def keep_one(df: DataFrame, width: int = 5, radius: int = 28, share: float = 0.55, id_col: str = "doc_id", text_col: str = "text", least: float = 0.8) -> DataFrame:
    """The rows, all columns, with one row (the smallest id) of each group of near copies: word shingles of `width`, similarity `least`.

    Candidates: sets of shingles meet in bands of two MinHash values (of pairs at 0.8, all but some 5 in a million meet in one of
    twelve); bit-sliced distance and MinHash signs drop those far below the similarity. Candidates only make components:
    within each, the Jaccard similarity of the sets themselves decides what is linked. Null texts are copies of empty ones; a
    row with a null id goes if a copy has an id; repeated rows leave one.
    """
    fields = [T.StructField("key", T.LongType()), T.StructField("fp", T.LongType()), T.StructField("bands", T.ArrayType(T.LongType())), T.StructField("signs", T.BinaryType())]
    got = map_texts(df, id_col, text_col, lambda: lambda texts: list(zip(*[sketch(t, width) for t in texts], strict=True)), fields).withColumnRenamed(id_col, "id")
    classes = cut(got.groupBy("key").agg(F.min("id").alias("rep"), *[F.first(c).alias(c) for c in ("fp", "bands", "signs")]))
    near = components(banded_links(classes.select("fp", F.col("key").alias("rep"), "bands", "signs"), radius, share))
    near = near.unionByName(near.select(F.col("root").alias("node"), "root").distinct())
    ids = classes.select("key", "rep")
    members = near.join(ids, F.col("node") == F.col("key")).select(F.col("key").alias("_own_key"), _tag("rep").alias("_own_id"), "root")
    texts = _with_key(df.select(F.col(id_col).alias("_id"), F.col(text_col).cast("string").alias("_text")), width, "_id", "_text")
    texts = texts.join(members, ["_own_key", "_own_id"]).dropDuplicates(["_own_key", "_own_id"]).select("root", F.col("_own_key").alias("key"), "_text")
    links_ = verified_links(cut(_sets(texts, width)), least)
    roots = components(links_)
    label = ids.join(roots, F.col("key") == F.col("node"), "left").withColumn("root", F.coalesce("root", "key"))
    kept = label.groupBy("root").agg(F.min(F.struct(F.col("rep").isNull().alias("none"), "rep", "key")).alias("first"))
    kept = kept.select(F.col("first.key").alias("_own_key"), _tag("first.rep").alias("_own_id"))
    chosen = _with_key(df, width, id_col, text_col).join(kept, ["_own_key", "_own_id"], "left_semi")
    one = W.partitionBy("_own_key", "_own_id").orderBy(F.xxhash64(*df.columns))
    return chosen.withColumn("_own_no", F.row_number().over(one)).where("_own_no = 1").select(*df.columns)


def _tag(id_col: str):
    """An id as text that is never null, so that it joins by plain equality."""
    return F.coalesce(F.concat(F.lit("i"), F.col(id_col).cast("string")), F.lit("n"))


def _with_key(df: DataFrame, width: int, id_col: str, text_col: str) -> DataFrame:
    """`df` with the key of each row's set of shingles and its id as text (`_own_key`, `_own_id`)."""
    at = df.columns.index(text_col)

    def work(batches):
        for b in batches:
            if b.num_rows:
                yield pa.RecordBatch.from_arrays([*b.columns, pa.array([set_key(shingles(t or "", width)) for t in b.column(at).to_pylist()], pa.int64())], names=[*b.schema.names, "_own_key"])

    return map_arrow(df, work, T.StructType([*df.schema, T.StructField("_own_key", T.LongType())])).withColumn("_own_id", _tag(id_col))


def _sets(texts: DataFrame, width: int) -> DataFrame:
    """(root, key, data) of (root, key, _text): the shingle hashes as bytes."""

    def work(batches):
        for b in batches:
            if b.num_rows:
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([shingles(t or "", width).tobytes() for t in b.column(2).to_pylist()], pa.binary())], names=["root", "key", "data"])

    return map_arrow(texts, work, T.StructType([T.StructField("root", T.LongType()), T.StructField("key", T.LongType()), T.StructField("data", T.BinaryType())]))
