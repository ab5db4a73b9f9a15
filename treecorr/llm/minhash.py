"""Near-dedup by ProbMinHash signatures, banding, verification and connected components.

Signatures: every shingle is a Poisson process whose rate is its weight; its arrivals fall on registers at random and a
register keeps the shingle that arrives first.  A text stops once no later arrival can change a register.  Two texts
agree on a register with the probability Jaccard similarity of their shingles weighted by how often they occur.  The
verdict is on the shingle sets, where weights part texts that differ only in repeats; so a text that repeats a shingle is
signed by presence as well, and meets others by either signature (a text without repeats has one for both).

Groups: texts with the same words form one class, represented once.  Classes that agree on a band meet in a group; its
hub is the member that resembles most others (by the sizes of its groups), and the others are verified against it by
their exact shingle sets.  What remains undecided in a group (members in different components that the triangle
inequality of the Jaccard distance doesn't part) is compared in blocks of bounded size: registers shortlist the pairs,
exact sets decide, and only links between components that no link joins yet leave the task.  So no group emits its pairs and no
links are capped.  Components are joined by label propagation over stored tables.

Edge cases: null and empty texts have no words and form one class of their own; texts under five words are one shingle;
ties go to the least key; a row without a key still gets its class's id (null if no member has a key); repeated rows are
copies; an empty table gives an empty table; further columns are ignored; a key that is itself named ``class_id`` leaves that
name to the key and the class is ``class_id_``; texts of any length are signed whole, in slices of bounded size.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treecorr.llm.common import materialize
from treecorr.llm.rolling import mix, prefix_sums, span_hash

SHINGLE, THRESHOLD = 5, 0.8
#: Copies from which a text's class is sent to its rows instead of the rows to the class.
HOT = 1024
#: 32 bands of 6 registers: a pair at similarity 0.8 shares a band with probability 0.99994.
BANDS, ROWS = 32, 6
#: Members of a block of an undecided group, and how far below the threshold the register estimate of a pair may lie to
#: be verified: at similarity 0.8, 192 registers show less than 0.65 with probability 4.9e-7 (binomial), so that such a pair
#: is missed by either with at most 6.01e-5, against the 5.96e-5 of the bands alone.
BLOCK, SLACK, SLICE = 1024, 0.15, 8192
BROADCAST_BYTES, PART_BYTES, PART_TEXTS, CHUNK_BYTES = 32 << 20, 1 << 21, 1024, 1 << 20
_SPACE = np.zeros(256, bool)
_SPACE[[32, *range(9, 14)]] = True
_ODD = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F], np.uint64)


def word_hashes(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start positions and hashes of the words (runs outside ASCII white space), in blocks cut at white space."""
    starts, hashes, at = [np.empty(0, np.int64)], [np.empty(0, np.uint64)], 0
    while at < len(data):
        end = min(at + CHUNK_BYTES, len(data))
        while end < len(data) and not (gap := np.flatnonzero(_SPACE[data[end : end + CHUNK_BYTES]])).size:
            end = min(end + CHUNK_BYTES, len(data))
        end = end + int(gap[0]) if end < len(data) else end
        part = data[at:end]
        space = np.concatenate(([True], _SPACE[part], [True]))
        edge = np.flatnonzero(space[1:] != space[:-1])
        lo, hi = edge[::2], edge[1::2]
        starts.append(lo + at)
        hashes.append(span_hash(prefix_sums(part), lo, hi))
        at = end
    return np.concatenate(starts), np.concatenate(hashes)


def shingle_hashes(texts: list[bytes], k: int = SHINGLE) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(shingle hashes, their text's number, and two hashes of each text's whole word sequence)."""
    data = np.frombuffer(b"\n".join(texts) + b"\n", np.uint8)
    begin = np.cumsum([0, *[len(t) + 1 for t in texts]])
    at, words = word_hashes(data)
    count = np.diff(np.searchsorted(at, begin))
    of = np.repeat(np.arange(len(texts)), count)
    first = np.cumsum(count) - count
    place = np.arange(len(words)) - first[of]
    whole = []
    for odd in _ODD[:2]:
        own = mix(words + (place.astype(np.uint64) + np.uint64(1)) * odd)
        sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(own)))
        whole.append(sums[first + count] - sums[first])
    padded = np.where(count > 0, np.maximum(count, k), 0)
    to = np.cumsum(padded) - padded
    w = np.zeros(int(padded.sum()), np.uint64)
    w[to[of] + place] = words
    n = np.maximum(padded - k + 1, 0) * (count > 0)
    of = np.repeat(np.arange(len(texts)), n)
    start = np.arange(len(of)) - np.repeat(np.cumsum(n) - n, n) + to[of]
    h = np.zeros(len(of), np.uint64)
    for j in range(k):
        h += mix(w[start + j] * _ODD[j % 5] + np.uint64(j))
    return mix(h), of, whole[0], whole[1]


def signatures(h: np.ndarray, of: np.ndarray, texts: int, registers: int, weights: np.ndarray | None = None) -> np.ndarray:
    """The shingle that arrives first at each register, as a texts x registers matrix (0 without shingles)."""
    first = np.full(texts * registers, np.inf)
    winner = np.zeros(texts * registers, np.uint64)
    bound = np.full(texts, np.inf)
    time = np.zeros(len(h))
    alive, turn = np.arange(len(h)), 0
    while len(alive):
        r = mix(h[alive] + np.uint64((turn * 2 + 1) * 0x9E3779B97F4A7C15 & (1 << 64) - 1))
        gap = -np.log1p(-(r >> np.uint64(11)).astype(float) * 2.0**-53)
        time[alive] += gap if weights is None else gap / weights[alive]
        register = (mix(r + _ODD[1]) % np.uint64(registers)).astype(np.int64)
        cell, t = of[alive] * registers + register, time[alive]
        np.minimum.at(first, cell, t)
        won = first[cell] == t
        winner[cell[won]] = h[alive[won]]
        if turn < 8 or turn % 16 == 0:
            live = np.unique(of[alive])
            bound[live] = first.reshape(texts, registers)[live].max(axis=1)
        alive = alive[t < bound[of[alive]]]
        turn += 1
    return winner.reshape(texts, registers)


def band_hashes(signature: np.ndarray, bands: int, rows: int) -> np.ndarray:
    out = np.repeat(np.arange(1, bands + 1, dtype=np.uint64)[None, :] * _ODD[0], len(signature), 0)
    cube = signature.reshape(len(signature), bands, rows)
    for j in range(rows):
        out = mix(out ^ mix(cube[:, :, j] + np.uint64(j)))
    return out


def _parts(column: pa.Array) -> Iterator[tuple[int, int, list[bytes]]]:
    """Slices of a text column of about ``PART_BYTES``."""
    held, size, start = [], 0, 0
    for i, t in enumerate(column):
        data = (t.as_py() or "").encode()
        if held and (size + len(data) > PART_BYTES or len(held) >= PART_TEXTS):
            yield start, i, held
            held, size, start = [], 0, i
        held.append(data)
        size += len(data)
    if held:
        yield start, len(column), held


def _node(a: np.ndarray, b: np.ndarray) -> pa.Array:
    return pa.array([x.tobytes() for x in np.stack((a, b), 1).astype(">u8")], pa.binary())


def _sign(bands: int, rows: int, weighted: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo, hi, texts in _parts(b.column(2)):
                h, of, x, y = shingle_hashes(texts)
                order = np.lexsort((h, of))
                h, of = h[order], of[order]
                first = np.flatnonzero(np.concatenate(([True], (h[1:] != h[:-1]) | (of[1:] != of[:-1])))) if len(h) else np.empty(0, np.int64)
                times, h, of = np.diff(np.append(first, len(h))).astype(float), h[first], of[first]
                registers = signatures(h, of, len(texts), bands * rows)
                filled = np.bincount(of, minlength=len(texts)) > 0
                keys = [k[None] for k in band_hashes(registers, bands, rows).view(np.int64)]
                short = (mix(registers) >> np.uint64(48)).astype("<u2")
                again = np.unique(of[times > 1]) if weighted else ()
                if len(again):  # texts that repeat a shingle, numbered anew
                    own = np.isin(of, again)
                    heavy = band_hashes(signatures(h[own], np.searchsorted(again, of[own]), len(again), bands * rows, times[own]), bands, rows).view(np.int64)
                    for n, k in zip(again.tolist(), heavy, strict=True):
                        keys[n] = np.stack((keys[n][0], k))
                offsets = np.concatenate(([0], np.cumsum(np.where(filled, [k.size for k in keys], 0))))
                lists = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(np.concatenate([np.empty(0, np.int64), *[k.ravel() for k, f in zip(keys, filled, strict=True) if f]])))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), b.column(1).slice(lo, hi - lo), _node(x, y), lists, pa.array([r.tobytes() for r in short], pa.binary())], names=["key", "place", "node", "bands", "registers"])

    return run


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for _, _, texts in _parts(b.column(0)):
            h, of, x, y = shingle_hashes(texts)
            cuts = np.searchsorted(of, np.arange(1, len(texts)))
            yield pa.RecordBatch.from_arrays([_node(x, y), pa.array([np.unique(p).view("i8") for p in np.split(h, cuts)], pa.list_(pa.int64()))], names=["node", "shingles"])


def components(edges: DataFrame) -> DataFrame:
    """Edges (a, b) to (node, root): every node that has an edge, with the least node of its component."""
    both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    labels = materialize(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("root")).select("node", F.least("node", "root").alias("root")))
    while True:
        near = both.join(labels.withColumnRenamed("node", "b"), "b").groupBy(F.col("a").alias("node")).agg(F.min("root").alias("offer"))
        moved = labels.join(near, "node").select("node", F.least("root", "offer").alias("root"), F.col("root").alias("was"))
        up = labels.select(F.col("node").alias("root"), F.col("root").alias("above"))
        new = materialize(moved.join(up, "root", "left").select("node", F.coalesce("above", "root").alias("root"), "was"))
        labels = new.select("node", "root")
        if not new.filter("root <> was").limit(1).count():
            return labels


def place_of(text: str) -> Column:
    return F.xxhash64(F.coalesce(F.col(text), F.lit("")))


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", threshold: float = THRESHOLD, bands: int = BANDS, rows: int = ROWS, weighted: bool = True, broadcast_bytes: int = BROADCAST_BYTES, with_place: bool = False, slack: float | None = SLACK) -> DataFrame:
    """key and class_id (the least key of the class) for every row; ``with_place`` adds place (hash of the text) and root
    (the class, also where keys are null or shared).

    ``weighted=False`` leaves out the signatures by counts.  ``slack=None`` verifies every pair of an undecided group that
    shares a band, whatever its registers show, so that nothing is missed but what the bands miss.
    """
    kind = docs.schema[key].dataType.simpleString()
    name = "class_id" if key != "class_id" else "class_id_"
    place = place_of(text)
    base = docs.select(F.col(key).alias("key"), place.alias("place"), F.col(text).alias("text"))
    signed = materialize(base.mapInArrow(_sign(bands, rows, weighted), f"key {kind}, place long, node binary, bands array<long>, registers binary"))
    nodes = materialize(signed.groupBy("node").agg(F.min(F.struct("key", "place")).alias("own"), F.min("key").alias("least"), F.count(F.lit(1)).alias("copies"), F.first("bands").alias("bands"), F.first("registers").alias("registers")))
    links = _links(base, nodes, threshold, broadcast_bytes, bands, slack)
    if links is None:
        classes = nodes.select("node", "copies", F.col("least").alias("class_id"), F.col("node").alias("root"))
    else:
        roots = components(links)
        led = nodes.select("node", "least").join(roots, "node")
        named = led.groupBy("root").agg(F.min("least").alias("class_id"))
        linked = led.join(named, "root").select("node", "root", F.col("class_id").alias("of_component"))
        classes = nodes.select("node", "copies", "least").join(linked, "node", "left").select("node", "copies", F.coalesce("of_component", "least").alias("class_id"), F.coalesce("root", "node").alias("root"))
    told = signed.select("key", "place", "node")
    hot = nodes.filter(F.col("copies") >= HOT).select("node")
    if hot.count() * 128 <= broadcast_bytes:  # a text that a third of all rows hold would bring them to one task
        few = F.broadcast(classes.filter(F.col("copies") >= HOT))
        out = told.join(few, "node").unionByName(told.join(F.broadcast(hot), "node", "left_anti").join(classes.filter(F.col("copies") < HOT), "node"))
    else:
        out = told.join(classes, "node")
    return out.select(F.col("key").alias(key), F.col("class_id").alias(name), *(["place", "root"] if with_place else []))


def _verify(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Exact set similarity ``s`` of pairs (hub, node).

    The hub's set comes last: its join is by sort and merge over rows that already hold the other set, so a hub that many
    members have is a large partition there, which adaptive execution splits.
    """
    x, y = sets.select(F.col("node").alias("hub"), F.col("shingles").alias("x")), sets.select("node", F.col("shingles").alias("y"))
    both = pairs.join(y, "node").join(x.hint("merge"), "hub").withColumn("i", F.size(F.array_intersect("x", "y")))
    return materialize(both.select("hub", "node", (F.col("i") / (F.size("x") + F.size("y") - F.col("i"))).alias("s")))


def _rooted(members: DataFrame, roots: DataFrame) -> DataFrame:
    return members.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))


def _links(base: DataFrame, nodes: DataFrame, threshold: float, broadcast_bytes: int, bands: int, slack: float | None) -> DataFrame | None:
    """Verified edges (a, b) that connect all classes at ``threshold`` or more; None if no two classes share a band."""
    spread = nodes.select("node", F.explode(F.when(F.size("bands") > bands, F.array_distinct("bands")).otherwise(F.col("bands"))).alias("grp"))
    sizes = spread.groupBy("grp").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
    groups = materialize(spread.join(sizes, "grp"))
    weights = groups.groupBy("node").agg(F.sum("n").alias("weight"))  # a text that many resemble comes first as a hub
    involved = materialize(nodes.join(weights, "node"))
    held = involved.count()
    if not held:
        return None
    wanted = involved.select(F.col("own.key").alias("own_key"), F.col("own.place").alias("place"))
    texts = base.join(F.broadcast(wanted) if held * 64 <= broadcast_bytes else wanted, "place").filter(F.col("key").eqNullSafe(F.col("own_key"))).select("text")
    sets = materialize(texts.mapInArrow(_sets, "node binary, shingles array<long>").groupBy("node").agg(F.first("shingles").alias("shingles")))

    # first round: one hub for each group
    groups = groups.select("grp", "node").join(involved.select("node", "weight"), "node")
    hubs = groups.groupBy("grp").agg(F.max_by("node", F.struct("weight", "node")).alias("hub"))
    met = materialize(groups.join(hubs, "grp").select("grp", "node", "hub").filter("node <> hub"))
    checked = _verify(met.select("hub", "node").distinct(), sets)
    edges = checked.filter(F.col("s") >= threshold).select(F.col("hub").alias("a"), F.col("node").alias("b"))
    roots = components(edges)
    # undecided: members of groups with several components that the triangle inequality of the distance doesn't part
    at = _rooted(met.join(checked, ["hub", "node"]), roots)
    hub_roots = roots.select(F.col("node").alias("hub"), F.col("root").alias("hub_root"))
    at = materialize(at.join(hub_roots, "hub", "left").select("grp", "node", "root", "s", (F.col("root") != F.coalesce("hub_root", "hub")).alias("outside")))
    near = at.filter("outside").groupBy("grp").agg(F.max("s").alias("nearest"))
    rest = at.join(near, "grp").filter(F.col("outside") | (F.col("s") <= F.col("nearest") + (1 - threshold) + 1e-9)).select("grp", "node", "root")
    several = materialize(rest.groupBy("grp").agg(F.count(F.lit(1)).alias("n"), F.min("root").alias("p"), F.max("root").alias("q")).filter("p <> q").select("grp", F.ceil(F.col("n") / BLOCK).alias("parts")))
    # blocks of one group meet in pairs (p, q), each pair in a call of its own
    member = rest.join(several, "grp").withColumn("part", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int"))
    own = F.struct(F.least("part", "to").alias("p"), F.greatest("part", "to").alias("q"))
    met = member.withColumn("to", F.explode(F.sequence(F.lit(0), F.col("parts").cast("int") - 1))).withColumn("pair", own)
    full = met.select("grp", "pair.p", "pair.q", "part", "node", "root").join(involved.select("node", "bands", "registers"), "node").join(sets, "node")
    more = materialize(full.groupBy("grp", "p", "q").applyInArrow(_link_blocks(threshold, bands, slack), "a binary, b binary"))
    return edges.unionByName(more)


def _link_blocks(threshold: float, bands: int, slack: float | None):
    """Links between members of different components of one group, one for each two components that are found to touch.

    The registers shortlist pairs (all of them without ``slack``), the exact shingle sets decide; a pair is looked at in the
    least of its common bands only, and not once its components are linked.
    """

    def both(lists: pa.ListArray) -> np.ndarray:
        """Bands by presence and by counts of each text, the former twice where they are the same."""
        cuts, values = lists.offsets.to_numpy(), lists.values.to_numpy()
        at = cuts[:-1, None] + np.arange(bands)[None, :]
        return np.stack((values[at], values[at + np.where(np.diff(cuts) > bands, bands, 0)[:, None]]), 1)

    def read(t: pa.Table) -> tuple:
        shingles = t["shingles"].combine_chunks()
        cuts = shingles.offsets.to_numpy()
        values = shingles.values.to_numpy()
        registers = np.stack([np.frombuffer(r.as_py(), "<u2") for r in t["registers"]])
        return t["node"].to_pylist(), t["root"].to_pylist(), both(t["bands"].combine_chunks()), registers, [values[lo:hi] for lo, hi in zip(cuts, cuts[1:], strict=False)]

    def pairs(x: tuple, y: tuple, own: bool, group: int) -> tuple[np.ndarray, np.ndarray]:
        m = x[3].shape[1]
        agree = np.zeros((len(x[0]), len(y[0])), np.int16)
        for r in range(m):
            agree += x[3][:, r, None] == y[3][None, :, r]
        i, j = np.nonzero(agree >= (-1 if slack is None else (threshold - slack) * m))
        if own:
            i, j = i[i < j], j[i < j]
        here = np.zeros(len(i), bool)
        for at in range(0, len(i), SLICE):  # the bands of many pairs at once would take most of a worker's memory
            p, q = i[at : at + SLICE], j[at : at + SLICE]
            mine = x[2][p][:, [0, 1, 0, 1]].reshape(len(p), -1)
            common = mine == y[2][q][:, [0, 1, 1, 0]].reshape(len(p), -1)
            here[at : at + SLICE] = np.where(common, mine, np.iinfo(np.int64).max).min(axis=1) == group
        i, j = i[here], j[here]
        order = np.argsort(-agree[i, j], kind="stable")
        return i[order], j[order]

    def run(t: pa.Table) -> pa.Table:
        group, p, q = (t[c][0].as_py() for c in ("grp", "p", "q"))
        own, others = (t.filter(pc.equal(t["part"], n)) for n in (p, q))
        up: dict[bytes, bytes] = {}
        left, right = [], []
        if not own.num_rows or not others.num_rows:
            return pa.table({"a": pa.array([], pa.binary()), "b": pa.array([], pa.binary())})
        x = read(own)
        y = x if p == q else read(others)

        def top(r: bytes) -> bytes:
            while r in up:
                r = up[r]
            return r

        for i, j in zip(*pairs(x, y, y is x, group), strict=True):
            r, s = top(x[1][i]), top(y[1][j])
            if r == s:
                continue
            common = len(np.intersect1d(x[4][i], y[4][j], assume_unique=True))
            if common >= threshold * (len(x[4][i]) + len(y[4][j]) - common):
                up[r] = s
                left.append(x[0][i])
                right.append(y[0][j])
        return pa.table({"a": pa.array(left, pa.binary()), "b": pa.array(right, pa.binary())})

    return run
