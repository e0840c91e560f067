"""Grouped prefix join: documents whose shingle sets have a Jaccard similarity of 0.75 and more.

Order of shingles: those of the lower half of hash values come first, by the number of
documents that have them and then by value; the upper half follows by value. Two sets
that reach the threshold share a shingle within their prefixes of that order
(``size - ceil(0.75 size) + 1`` shingles), whatever the order is; the rare-first one
leaves most prefixes without any shingle that another document has.

1. Equal sets are one document, that of least id.
2. The lower halves meet by hash range as counts a chunk of documents, so each learns which of its
   shingles are shared, and by how many; documents without a shared prefix shingle drop out.
3. Documents with the same size and the same prefix are one group, led by its least id.
4. Groups that share a prefix shingle and lie in the same or neighbouring size class are
   candidates. Candidates that hang together are a cluster, cut into blocks; blocks whose sizes
   exclude a link never meet.
5. Where two blocks meet, pairs of groups are filtered by their sizes and by what their prefixes have in
   common; the rest is expanded, and the members' whole sets are compared. A spanning forest of the
   links is returned; never the pairs.

Sets travel as packed numpy arrays. Joins back to a group's leader get the groups of very many rows
by broadcast, so no key carries more rows than ``HOT_ROWS`` into one task; all other joins are by
shuffle, as their tables grow with the documents.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathforest.llm.components import components
from pathforest.llm.scratch import discard, give_back, materialise, measured
from pathforest.llm.shingles import overlap, shingle_sets

#: Similarity as a fraction of whole numbers.
NEED, OF = 75, 100
LOWER_HALF = np.uint64(1 << 63)
#: Shingles of a hash range, documents and shingles of a chunk, documents and shingles of a block.
RANGE_SHINGLES, CHUNK_DOCS, CHUNK_SHINGLES, BLOCK_DOCS, BLOCK_SHINGLES = 1 << 18, 2000, 1 << 17, 256, 1 << 20
#: A list of ids up to this length is broadcast; a longer one is joined by shuffle.
BROADCAST_IDS = 2_000_000
#: Groups of more rows are joined by broadcast; there are at most a HOT_ROWS-th as many as rows.
HOT_ROWS = 1000


def _grouped(df: DataFrame, name: str) -> DataFrame:
    return materialise(df, name, hot=F.count_if(F.col("rows") > HOT_ROWS))


def _listed(df: DataFrame, name: str) -> DataFrame:
    return materialise(df, name, n=F.count("*"))


#: Sizes of one band differ by a tenth at most; bands further apart than this can't link.
BAND, BANDS_APART = 1.1, 4


def prefix_length(n: int) -> int:
    return n + (-NEED * n // OF) + 1


def _lower(x: np.ndarray) -> int:
    """How many shingles are sent out: the lower half, and as many more as a prefix needs."""
    return max(int(np.searchsorted(x, LOWER_HALF)), prefix_length(len(x))) if len(x) else 0


def is_linked(a: np.ndarray, b: np.ndarray) -> bool:
    both = overlap(a, b)
    return OF * both >= NEED * (len(a) + len(b) - both) and both > 0


def _digest(raw: bytes) -> bytes:
    return hashlib.blake2b(raw, digest_size=16).digest()


def _sketch(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``id, n, lower, full``: set size, shingles sent out and the digest of the set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, lower, full = [], [], []
            for x in shingle_sets(batch.column(1).to_pylist()):
                n.append(len(x))
                lower.append(_lower(x))
                full.append(_digest(x.tobytes()))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(lower, pa.int64()), pa.array(full, pa.binary())], names=["id", "n", "lower", "full"])
        give_back()

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "id bigint, n bigint, lower bigint, full binary")


def _without(docs: DataFrame, ids: DataFrame, id_col: str, how: str = "left_anti") -> DataFrame:
    """Rows of ``docs`` without (or with) the ids of a table written with its count, broadcast if they are few."""
    listed = ids.select(F.col("id").alias(id_col))
    return docs.join(F.broadcast(listed) if measured(ids, "n") <= BROADCAST_IDS else listed.hint("merge"), id_col, how)


def _look_up(rows: DataFrame, groups: DataFrame, on: list[str]) -> DataFrame:
    """``rows`` inner-joined with a table of groups, whose column ``rows`` counts them; many-row groups by broadcast.

    The table was written with the number of its many-row groups, ``hot``.
    """
    few = measured(groups, "hot")
    hot, cold = groups.where(F.col("rows") > HOT_ROWS).drop("rows"), groups.where(F.col("rows") <= HOT_ROWS).drop("rows")
    if not few:
        return rows.join(groups.drop("rows").hint("merge"), on)
    if few > BROADCAST_IDS:
        return rows.join(groups.drop("rows").hint("merge"), on)  # AQE splits what is still skewed
    named = rows.join(F.broadcast(hot), on)
    rest = rows.join(F.broadcast(hot.select(on)), on, "left_anti")
    return named.unionByName(rest.join(cold.hint("merge"), on).select(named.columns))


def _chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[list[int], list[np.ndarray]]]:
    ids: list[int] = []
    sets: list[np.ndarray] = []
    size = 0
    for batch in batches:
        for i, x in zip(batch.column(0).to_pylist(), shingle_sets(batch.column(1).to_pylist()), strict=True):
            if ids and (len(ids) >= CHUNK_DOCS or size + len(x) > CHUNK_SHINGLES):
                yield ids, sets
                ids, sets, size = [], [], 0
            if len(x):
                ids.append(i)
                sets.append(x)
                size += len(x)
    if ids:
        yield ids, sets


#: A shingle of a chunk, how many documents there have it, and its place among the chunk's shingles.
_COUNTED = np.dtype([("shingle", "<u8"), ("docs", "<u2")])
_SHARED = np.dtype([("place", "<u4"), ("df", "<u4"), ("shingle", "<u8")])
_DOC = np.dtype([("id", "<i8"), ("n", "<i8"), ("lower", "<i8")])


def _sent(leaders: DataFrame, ranges: int) -> DataFrame:
    """``span, chunk, first, blob``: each chunk's counted shingles by hash range, from place ``first`` on.

    Span -1 holds the chunk's documents (``first`` says how many) and, shingle by shingle, which of them have it.
    """
    width = (1 << 64) // ranges + 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, sets in _chunks(batches):
            sent = [x[: _lower(x)] for x in sets]
            about = np.zeros(len(ids), _DOC)
            about["id"], about["n"], about["lower"] = ids, [len(x) for x in sets], [len(x) for x in sent]
            every = np.concatenate(sent)
            order = np.argsort(every, kind="stable")
            owner = np.repeat(np.arange(len(ids), dtype="<u2"), about["lower"])[order]
            every = every[order]
            start = np.flatnonzero(np.concatenate(([True], every[1:] != every[:-1])))
            counted = np.zeros(len(start), _COUNTED)
            counted["shingle"], counted["docs"] = every[start], np.diff(np.append(start, len(every)))
            bounds = np.arange(1, ranges, dtype=object) * width
            cuts = np.concatenate(([0], np.searchsorted(counted["shingle"], bounds.astype(np.uint64)), [len(counted)]))
            chunk = int.from_bytes(hashlib.blake2b(about.tobytes() + every.tobytes(), digest_size=7).digest(), "little")
            spans, firsts, blobs = [-1], [len(ids)], [about.tobytes() + np.uint32(len(counted)).tobytes() + counted["docs"].tobytes() + owner.tobytes()]
            for span in np.flatnonzero(np.diff(cuts)):
                spans.append(int(span))
                firsts.append(int(cuts[span]))
                blobs.append(counted[cuts[span] : cuts[span + 1]].tobytes())
            yield pa.RecordBatch.from_arrays(
                [pa.array(spans, pa.int64()), pa.array([chunk] * len(spans), pa.int64()), pa.array(firsts, pa.int64()), pa.array(blobs, pa.binary())],
                names=["span", "chunk", "first", "blob"],
            )
        give_back()

    return leaders.mapInArrow(run, "span bigint, chunk bigint, first bigint, blob binary")


def _find_shared(group: pa.Table) -> pa.Table:
    """Of one hash range: each chunk's shingles that two or more documents have, with their number.

    A very common shingle comes once a chunk, whatever the number of its documents.
    """
    parts = [np.frombuffer(b, _COUNTED) for b in group["blob"].to_pylist()]
    cuts = np.cumsum([len(p) for p in parts])[:-1]
    every = np.concatenate(parts)
    _, place = np.unique(every["shingle"], return_inverse=True)
    df = np.bincount(place, weights=every["docs"])[place].astype(np.int64)
    kept, out = [], []
    for chunk, first, part, found in zip(group["chunk"].to_pylist(), group["first"].to_pylist(), parts, np.split(df, cuts), strict=True):
        at = np.flatnonzero(found > 1)
        if len(at):
            shared = np.zeros(len(at), _SHARED)
            shared["place"], shared["df"], shared["shingle"] = first + at, np.minimum(found[at], 2**32 - 1), part["shingle"][at]
            kept.append(chunk)
            out.append(shared.tobytes())
    n = len(kept)
    return pa.table({"span": pa.array([0] * n, pa.int64()), "chunk": pa.array(kept, pa.int64()), "first": pa.array([0] * n, pa.int64()), "blob": pa.array(out, pa.binary())})


def _choose_prefixes(group: pa.Table) -> pa.Table:
    """Of one chunk: ``id, n, key, rest, prefix`` of each document with a shared prefix shingle.

    ``prefix`` holds the shared ones, sorted; a prefix that also holds others is like no other, which ``key`` says.
    """
    span, firsts, blobs = group["span"].to_numpy(), group["first"].to_numpy(), group["blob"].to_pylist()
    own = int(np.flatnonzero(span == -1)[0])
    blob, docs = blobs[own], int(firsts[own])
    about = np.frombuffer(blob, _DOC, docs)
    at = docs * _DOC.itemsize
    distinct = int(np.frombuffer(blob, "<u4", 1, at)[0])
    counts = np.frombuffer(blob, "<u2", distinct, at + 4).astype(np.int64)
    owner = np.frombuffer(blob, "<u2", -1, at + 4 + 2 * distinct)
    starts = np.cumsum(counts) - counts
    shared = np.concatenate([np.frombuffer(b, _SHARED) for s, b in zip(span, blobs, strict=True) if s != -1] or [np.zeros(0, _SHARED)])
    many = counts[shared["place"]]
    run = np.repeat(starts[shared["place"]] - (np.cumsum(many) - many), many) + np.arange(many.sum())
    doc, shingle, df = owner[run].astype(np.int64), np.repeat(shared["shingle"], many), np.repeat(shared["df"], many)
    upper = shingle >= LOWER_HALF
    order = np.lexsort((shingle, np.where(upper, 0, df), upper, doc))
    doc, shingle, upper = doc[order], shingle[order], upper[order]
    has = np.bincount(doc, minlength=docs)
    length = np.array([prefix_length(int(n)) for n in about["n"]])
    room = length - (about["lower"] - has)
    rank = np.arange(len(doc)) - np.repeat(np.cumsum(has) - has, has)
    # shingles of the upper half were sent only to fill a prefix, so all of them belong to it
    taken = (rank < room[doc]) | upper
    doc, shingle = doc[taken], shingle[taken]
    has = np.bincount(doc, minlength=docs)
    ids, keys, prefixes = [], [], []
    kept = np.flatnonzero(has)
    for k, part in zip(kept, np.split(shingle, np.cumsum(has[kept])[:-1]) if len(kept) else [], strict=True):
        raw = np.sort(part).tobytes()
        ids.append(int(about["id"][k]))
        keys.append(_digest(raw if has[k] >= length[k] else raw + b"of" + int(about["id"][k]).to_bytes(8, "little", signed=True)))
        prefixes.append(raw)
    return pa.table(
        {
            "id": pa.array(ids, pa.int64()),
            "n": pa.array(about["n"][kept], pa.int64()),
            "key": pa.array(keys, pa.binary()),
            "rest": pa.array((about["n"] - length)[kept], pa.int64()),
            "prefix": pa.array(prefixes, pa.binary()),
        }
    )


def _posts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``shingle, id, n`` of every prefix shingle of a group."""
    for batch in batches:
        blobs = batch.column(2).to_pylist()
        sizes = np.array([len(b) // 8 for b in blobs], np.int64)
        yield pa.RecordBatch.from_arrays(
            [pa.array(np.frombuffer(b"".join(blobs), "<i8")), *[pa.array(np.repeat(batch.column(k).to_numpy(), sizes)) for k in (0, 1)]], names=["shingle", "id", "n"]
        )


def _candidate_links(posts: DataFrame) -> DataFrame:
    """``a, b``: for each shingle and size class, every group with the least one.

    A class spans sizes up to 4/3 of its least. Each group is at home in its class and a guest of
    the next, so any two groups whose sizes allow a link meet in a class.
    """
    size_class = F.floor(F.log("n") / F.log(F.lit(OF / NEED)) + 1e-9).cast("int")
    placed = posts.withColumn("home", F.explode(F.array(F.lit(0), F.lit(1)))).withColumn("class", size_class + F.col("home"))
    lists = placed.groupBy("shingle", "class").agg(F.min("id").alias("a"), F.count("*").alias("rows"), F.min("home").alias("first"))
    lists = _grouped(lists.where("rows > 1 AND first = 0").select("shingle", "class", "a", "rows"), "join-lists")
    return _look_up(placed.select("shingle", "class", "id"), lists, ["shingle", "class"]).where("id != a").select("a", F.col("id").alias("b")).distinct()


def _common(sets: list[np.ndarray], split: int) -> np.ndarray:
    """Sizes of the intersections of the first ``split`` sets with the others (``split`` = 0: of all with all).

    Products of 0/1 matrices over the elements that two or more sets have.
    """
    n = len(sets)
    sizes = np.array([len(x) for x in sets], np.int64)
    every = np.concatenate(sets) if n else np.zeros(0, np.uint64)
    owner = np.repeat(np.arange(n), sizes)
    _, place, counts = np.unique(every, return_inverse=True, return_counts=True)
    common = counts[place] > 1
    owner, place = owner[common], place[common]
    _, place = np.unique(place, return_inverse=True)
    width = int(place.max()) + 1 if len(place) else 0
    both = np.zeros((split or n, n - split), np.float64)
    order = np.argsort(place, kind="stable")
    owner, place = owner[order], place[order]
    for begin in range(0, width, 8192):
        a, b = np.searchsorted(place, (begin, begin + 8192))
        x = np.zeros((n, min(8192, width - begin)), np.float32)
        x[owner[a:b], place[a:b] - begin] = 1
        both += (x[:split] if split else x) @ x[split:].T
    return both


def group_pairs(sizes: np.ndarray, rests: np.ndarray, prefixes: list[np.ndarray], split: int) -> np.ndarray:
    """Which pairs of groups may link: by their sizes, and by the shingles that their prefixes share.

    The prefix that ends first in the order has nothing in common with the other's rest, so the intersection
    is at most what the prefixes share and the longer rest.
    """
    shared = _common(prefixes, split)
    left, right = (sizes[:split], sizes[split:]) if split else (sizes, sizes)
    rest_left, rest_right = (rests[:split], rests[split:]) if split else (rests, rests)
    alike = (OF * left[:, None] >= NEED * right[None]) & (OF * right[None] >= NEED * left[:, None])
    most = shared + np.maximum(rest_left[:, None], rest_right[None])
    return alike & (shared > 0) & ((OF + NEED) * most >= NEED * (left[:, None] + right[None]))


def link_forest(ids: np.ndarray, sets: list[np.ndarray], split: int, allowed: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Links between the first ``split`` sets and the others (``split`` = 0: among all), as a spanning forest.

    Only pairs in ``allowed`` are looked at; sets without any are left out before the products.
    """
    n = len(sets)
    if allowed is not None:
        busy = np.concatenate((allowed.any(axis=1), allowed.any(axis=0))) if split else allowed.any(axis=1) | allowed.any(axis=0)
        if not busy.any():
            return []
        if not busy.all():
            at = np.flatnonzero(busy)
            cut = int(busy[:split].sum())
            smaller = allowed[np.ix_(at[:cut], at[cut:] - split)] if split else allowed[np.ix_(at, at)]
            return link_forest(ids[at], [sets[i] for i in at], cut, smaller)
    sizes = np.array([len(x) for x in sets], np.int64)
    both = _common(sets, split)
    left = sizes[:split] if split else sizes
    linked = (both > 0) & (OF * both >= NEED * (left[:, None] + sizes[None, split:] - both))
    if allowed is not None:
        linked &= allowed
    a, b = np.nonzero(linked if split else np.triu(linked, 1))
    b = b + split
    root = list(range(n))

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    out = []
    for i, j in zip(a.tolist(), b.tolist(), strict=True):
        p, q = find(i), find(j)
        if p != q:
            root[max(p, q)] = min(p, q)
            out.append((int(ids[i]), int(ids[j])))
    return out


def _dealt(clusters: DataFrame) -> DataFrame:
    """``id, leader, component, i, j, own``: the blocks of each cluster that a document meets.

    A cluster that fits is one block. A larger one is cut by bands of sizes and by hash, and only
    blocks of bands near enough meet; a block meets each earlier one and itself (i >= j).
    """
    whole = clusters.groupBy("component").agg((F.count("*") <= BLOCK_DOCS).alias("few"), (F.sum("n") <= BLOCK_SHINGLES).alias("short"), F.count("*").alias("rows"))
    whole = _grouped(whole.select("component", (F.col("few") & F.col("short")).alias("fits"), "rows"), "join-clusters-fit")
    band = F.when(F.col("fits"), F.lit(0)).otherwise(F.floor(F.log("n") / F.log(F.lit(BAND)))).cast("int")
    placed = materialise(_look_up(clusters, whole, ["component"]).withColumn("band", band).drop("fits"), "join-banded")
    blocks = placed.groupBy("component", "band").agg(
        F.greatest(F.ceil(F.count("*") / BLOCK_DOCS), F.ceil(F.sum("n") / BLOCK_SHINGLES), F.lit(1)).cast("int").alias("blocks"), F.count("*").alias("rows")
    )
    # a cluster has as many bands as its sizes have steps of a tenth
    bands = _grouped(
        blocks.groupBy("component").agg(F.sort_array(F.collect_list(F.struct("band", "blocks"))).alias("bands"), F.sum("rows").alias("rows")), "join-bands"
    )
    near = F.filter("bands", lambda x: F.abs(x["band"] - F.col("band")) <= BANDS_APART)
    others = F.flatten(F.transform(near, lambda x: F.transform(F.sequence(F.lit(0), x["blocks"] - 1), lambda k: F.struct(x["band"].alias("band"), k.alias("k")))))
    mine = F.get(F.filter("bands", lambda x: x["band"] == F.col("band")), F.lit(0))["blocks"]
    dealt = _look_up(placed, bands, ["component"]).withColumn("own", F.struct("band", F.pmod(F.xxhash64("id"), mine).cast("int").alias("k")))
    met = dealt.withColumn("other", F.explode(others))
    return met.select("id", "leader", "component", F.greatest("own", "other").alias("i"), F.least("own", "other").alias("j"), (F.col("own") >= F.col("other")).alias("left"))


def _verify(docs: DataFrame, clusters: DataFrame, prefixes: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``a, b``: a spanning forest of the links in each cluster."""
    listed = _listed(clusters.select("id").distinct(), "join-listed")
    rows = _without(docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")), listed, "id", "left_semi")

    def to_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for begin in range(0, batch.num_rows, 512):
                part = batch.slice(begin, 512)
                found = list(shingle_sets(part.column(1).to_pylist()))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(x) for x in found], pa.int64()), pa.array([x.tobytes() for x in found], pa.binary())], names=["id", "n", "set"])
        give_back()

    sets = rows.mapInArrow(to_sets, "id bigint, n bigint, set binary")
    sketched = prefixes.select("id", "n", "rest", "prefix")
    shipped = sets.join(sketched.hint("merge"), ["id", "n"]).join(_dealt(clusters).hint("merge"), "id")

    def run(group: pa.Table) -> pa.Table:
        same = group["i"][0].as_py() == group["j"][0].as_py()
        left = group["left"].to_numpy()
        order = np.argsort(~left, kind="stable")
        split = 0 if same else int(left.sum())
        found = []
        if same or 0 < split < len(left):
            table = group.take(pa.array(order))
            leader, n, rest = (table[c].to_numpy() for c in ("leader", "n", "rest"))
            sides = [(0, len(leader))] if same else [(0, split), (split, len(leader))]
            firsts, place, count = [], np.zeros(len(leader), np.int64), 0
            for begin, end in sides:
                named = np.stack((leader[begin:end], n[begin:end]), axis=1)
                _, first, inverse = np.unique(named, axis=0, return_index=True, return_inverse=True)
                firsts.append(first + begin)
                place[begin:end] = inverse.ravel()
                count = count or len(first)
            first = np.concatenate(firsts)
            blobs = table["prefix"]
            may = group_pairs(n[first], rest[first], [np.frombuffer(blobs[int(k)].as_py(), "<u8") for k in first], 0 if same else count)
            if same:
                may |= np.eye(len(first), dtype=bool)  # members of a group meet each other
                allowed = may[np.ix_(place, place)]
                np.fill_diagonal(allowed, False)
            else:
                may |= (leader[firsts[0]][:, None] == leader[firsts[1]][None]) & (n[firsts[0]][:, None] == n[firsts[1]][None])
                allowed = may[np.ix_(place[:split], place[split:])]
            found = link_forest(table["id"].to_numpy(), [np.frombuffer(b, "<u8") for b in table["set"].to_pylist()], split, allowed)
        return pa.table({"a": pa.array([x[0] for x in found], pa.int64()), "b": pa.array([x[1] for x in found], pa.int64())})

    return shipped.groupBy("component", "i", "j").applyInArrow(run, "a bigint, b bigint")


def shingle_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col, n_shingles, component_id``: one row for each row of ``docs``.

    Null and empty texts have no shingles and link with nothing; texts of fewer than five words
    are one shingle of all their words. Rows that repeat an id count as one document with the
    links of all of them; repeated texts under other ids are linked. Null ids stay alone.
    An empty table gives no rows; other columns are not read.
    """
    thin = materialise(_sketch(docs, id_col, text_col), "join-sketch", sent=F.sum("lower"))
    used = thin.where("n > 0 AND id IS NOT NULL")
    led = _grouped(used.groupBy("full").agg(F.min("id").alias("leader"), F.count("*").alias("rows")), "join-equal")
    members = materialise(_look_up(used.select("id", "n", "full"), led, ["full"]).select("id", "n", "leader"), "join-members")
    # ids none of whose rows leads equal sets
    others = members.groupBy("id").agg(F.max(F.col("id") == F.col("leader")).alias("leads")).where("NOT leads")
    others = _listed(others.select("id"), "join-others")
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")).where("id IS NOT NULL")
    leaders = _without(rows, others, "id")

    total = measured(thin, "sent") or 0
    ranges = max(1, -(-total // RANGE_SHINGLES))
    # written, as rows behind a shuffle have no fixed order and both sides must see the same chunks
    sent = materialise(_sent(leaders, ranges), "join-sent")
    shape = "span bigint, chunk bigint, first bigint, blob binary"
    shared = sent.where("span >= 0").groupBy("span").applyInArrow(_find_shared, shape)
    chosen = shared.unionByName(sent.where("span < 0")).groupBy("chunk").applyInArrow(_choose_prefixes, "id bigint, n bigint, key binary, rest bigint, prefix binary")
    prefixes = materialise(chosen, "join-prefixes")
    discard(sent)

    groups = _grouped(prefixes.groupBy("n", "key").agg(F.min("id").alias("leader"), F.count("*").alias("rows"), F.first("prefix").alias("prefix")), "join-groups")
    posts = materialise(groups.select(F.col("leader").alias("id"), "n", "prefix").mapInArrow(_posts, "shingle bigint, id bigint, n bigint"), "join-posts")
    alone = groups.where("rows > 1").select(F.col("leader").alias("a"), F.col("leader").alias("b"))
    clustered = components(_candidate_links(posts).unionByName(alone)).withColumnRenamed("id", "leader")
    grouped = _look_up(prefixes.select("id", "n", "key"), groups, ["n", "key"]).select("id", "n", "leader")
    counted = groups.groupBy("leader").agg(F.sum("rows").alias("rows"))
    placed = _grouped(clustered.join(counted.hint("merge"), "leader"), "join-placed")
    clusters = materialise(_look_up(grouped, placed, ["leader"]).select("id", "n", "leader", "component"), "join-clusters")
    links = materialise(_verify(docs, clusters, prefixes, id_col, text_col), "join-forest")
    again = materialise(members.groupBy("id").agg(F.collect_set("leader").alias("leaders"), F.count("*").alias("rows")).where("rows > 1"), "join-again", n=F.count("*"))
    if measured(again, "n"):  # an id links all that its rows lead to
        links = links.unionByName(again.select(F.explode("leaders").alias("a"), F.col("id").alias("b")))
    found = materialise(components(links), "join-found")
    # every copy takes its leader's component: again a join on a leader of many rows
    led = _grouped(members.groupBy("leader").agg(F.count("*").alias("rows")).join(found.withColumnRenamed("id", "leader").hint("merge"), "leader", "left").select("leader", "rows", F.coalesce("component", "leader").alias("component")), "join-led")
    named = _look_up(members.select("id", "leader"), led, ["leader"]).groupBy("id").agg(F.min("component").alias("component_id"))
    answer = thin.select("id", F.col("n").alias("n_shingles")).join(named.hint("merge"), "id", "left").select(
        F.col("id").alias(id_col), "n_shingles", F.coalesce("component_id", "id").alias("component_id")
    )
    answer = materialise(answer, "join-answer")
    discard(thin, members, others, prefixes, groups, posts, placed, clusters, again, found, led)
    return answer


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` without the rows whose component has a smaller id; columns stay as they are.

    Of rows with one id and one text, one stays. Rows without an id are grouped by equal texts, also with the rows
    that have one; their near copies stay, as do those with null or blank texts.
    """
    found = shingle_components(docs, id_col, text_col)
    dropped = _listed(found.where(F.col(id_col) != F.col("component_id")).select(F.col(id_col).alias("id")).distinct(), "join-dropped")
    kept = _without(docs, dropped, id_col)
    counted = docs.groupBy(F.col(id_col).alias("id")).agg(F.count("*").alias("rows"))
    several = materialise(counted.where("rows > 1 OR id IS NULL"), "join-repeated", n=F.count("*"), nameless=F.count_if(F.col("id").isNull()))
    if not measured(several, "n"):
        return kept
    repeated = _listed(several.where("id IS NOT NULL").select("id"), "join-twice")
    digest = F.sha2(F.col(text_col), 256)
    named = kept.where(F.col(id_col).isNotNull())
    once = _without(named, repeated, id_col)
    each = _without(named, repeated, id_col, "left_semi").withColumn("__digest", digest).dropDuplicates([id_col, "__digest"]).drop("__digest")
    out = once.unionByName(each)
    if not measured(several, "nameless"):
        return out
    nameless, blank = kept.where(F.col(id_col).isNull()), ~F.coalesce(F.col(text_col).rlike(r"\S"), F.lit(False))
    alike = nameless.where(~blank).withColumn("__digest", digest).dropDuplicates(["__digest"])
    known = named.select(digest.alias("__digest")).where("__digest IS NOT NULL").distinct()
    return out.unionByName(alike.join(known, "__digest", "left_anti").drop("__digest")).unionByName(nameless.where(blank))
