"""Set similarity join on word shingles, answered as components: exact but for a stated miss rate of candidates at low thresholds.

1. Each text becomes a set of hashed shingles; equal sets are one class.
2. Sets that can be similar are brought together. At thresholds of about 0.88
   and more this is exact: a pair at the threshold differs in at most d tokens,
   so of d + 1 + e segments of the hash space at least 1 + e are equal in both.
   Below, segments would be too short to tell, and bands of minima stand in,
   as many as miss a pair at the threshold with a probability of MAX_MISS at
   most. Sets that share a
   signature fall into one cluster (by union-find on a star of each signature).
3. Within a cluster, index lists by token are kept in blocks by position. A set
   that is probed walks the lists of its rarest tokens only, and skips the blocks
   whose sizes or positions rule out the overlap that is needed, with room for
   the sets that differ from it in few tokens. Such sets then take over its
   answers and overlaps, and only correct them by the lists of the tokens that
   differ.
4. The links are given as a forest per cell, and the number of links of each set.

Clusters are cut into blocks and compared block by block, so that no task holds
a whole group and a large one is shared by many; a cell returns no more links
than it has sets. Texts are hashed once; what is dealt to cells are sets.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ccengine.llm.common import pick, read
from ccengine.llm.shingles import mix, set_fingerprint, shingle_set
from ccengine.operators.components import connected_components
from ccengine.plans.checkpoints import cut

ENTRIES = 1 << 17
#: A block of a cluster holds about so many shingles or sets at most; clusters of more than SPLIT_SETS are cut in up to SPLIT_BLOCKS to share the work.
BLOCK_TOKENS, BLOCK_SETS, SPLIT_SETS, SPLIT_BLOCKS = 1_500_000, 2048, 96, 8
#: Least mean size of a segment; how often bands of minima may miss a pair at the threshold; minima of all bands that are taken, if that allows it.
SEGMENT_TOKENS, MAX_MISS, MINIMA = 8, 4e-9, 384


def size_classes(largest: int, num: int, den: int) -> list[int]:
    """Lower bounds of the size classes; sizes of a similar pair lie in one class or in neighbours."""
    bounds = [1]
    while bounds[-1] <= largest:
        bounds.append(max(bounds[-1] + 1, -(-bounds[-1] * 3 // 2), -(-bounds[-1] * den // num)))
    return bounds


def segment_plan(k: int, bounds: list[int], num: int, den: int) -> tuple[int, int]:
    """Segments of class k, and how many of them may be empty in a set before its empty ones count too."""
    upper = bounds[k + 1] - 1
    differ = (den - num) * 2 * upper // (den + num)
    least = max(1, -(-bounds[k] * num // den))
    segments = differ + 1
    spare = 0
    if differ:
        for _ in range(8):  # more spare segments make emptier ones; settles at once
            empty = (segments + spare) * np.exp(-least / (segments + spare))
            spare = int(2 + np.ceil(empty + 4 * np.sqrt(empty)))
            if spare > segments:
                spare = segments
                break
    return segments + spare, spare


def signatures(tokens: np.ndarray, num: int, den: int) -> np.ndarray:
    """Signed 64-bit signatures of a sorted set: two sets at the threshold share at least one."""
    n = tokens.size
    bounds = size_classes(n * den // num + 1, num, den)
    k = int(np.searchsorted(bounds, n, "right")) - 1
    out = []
    for c in (k, k + 1):
        if c > k and n * den < num * bounds[c]:
            continue
        if c + 1 >= len(bounds):
            bounds = size_classes(bounds[c] * 2, num, den)
        count, spare = segment_plan(c, bounds, num, den)
        place = ((tokens >> np.uint64(32)) * np.uint64(count)) >> np.uint64(32)
        first = np.flatnonzero(np.concatenate(([True], place[1:] != place[:-1])))
        body = np.add.reduceat(mix(tokens), first)
        salt = mix(np.uint64(c * 1_000_003 + 17) + place[first] * np.uint64(0x9E3779B97F4A7C15))
        out.append(mix(body ^ salt))
        if count - first.size > spare:
            gone = np.setdiff1d(np.arange(count, dtype=np.uint64), place[first])
            out.append(mix(mix(np.uint64(c * 1_000_003 + 29) + gone * np.uint64(0x9E3779B97F4A7C15))))
    return np.concatenate(out).view(np.int64)


def band_plan(num: int, den: int) -> tuple[int, int]:
    """Bands, and minima of a band: as many minima as MINIMA allows, and bands for MAX_MISS at the threshold (64 of 6 at 0.8)."""
    bands = lambda rows: max(1, math.ceil(math.log(MAX_MISS) / math.log1p(-((num / den) ** rows))))
    rows = 1
    while bands(rows + 1) * (rows + 1) <= MINIMA:
        rows += 1
    return bands(rows), rows


@lru_cache(maxsize=8)
def _factors(count: int) -> np.ndarray:
    return np.random.default_rng(77).integers(0, 1 << 63, count, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def minhash_signatures(tokens: np.ndarray, bands: int, rows: int) -> np.ndarray:
    """Signed 64-bit signatures of bands of so many minima each."""
    factors = _factors(bands * rows)
    least = np.concatenate([(factors[at : at + 32, None] * tokens[None, :]).min(1) for at in range(0, factors.size, 32)]).reshape(bands, rows)
    out = mix(np.arange(bands, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    for row in range(rows):
        out = mix(out ^ least[:, row])
    return out.view(np.int64)


def signatures_for(num: int, den: int, exact: bool = False):
    """Segments where they hold SEGMENT_TOKENS tokens at least; at lower thresholds they would be so short that
    common passages alone tie unlike documents together, and bands of minima take their place, unless exact is asked for.
    """
    if exact or den + num >= 2 * SEGMENT_TOKENS * (den - num):
        return lambda t: signatures(t, num, den)
    bands, rows = band_plan(num, den)
    return lambda t: minhash_signatures(t, bands, rows)


def _texts(column) -> Iterator[str | None]:
    for i in range(len(column)):
        yield column[i].as_py()


def _sets(docs: DataFrame, width: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [(t.size, *set_fingerprint(t)) for t in (shingle_set(x, width) for x in _texts(batch.column("text")))]
            n, a, b = (pa.array(list(c), pa.int64()) for c in (zip(*got) if got else ((), (), ())))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), n, a, b], names=["doc_id", "n", "f1", "f2"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, n bigint, f1 bigint, f2 bigint")


def _entries(docs: DataFrame, width: int, num: int, den: int, exact: bool) -> DataFrame:
    """(sig, f1): the signatures of all sets, thinned within each task.

    Of the sets that share a signature in one batch only the least goes on under
    it; the others are tied to that one by a signature of the two of them.
    """

    def flush(sig: np.ndarray, f1: np.ndarray) -> pa.RecordBatch:
        order = np.lexsort((f1, sig))
        sig, f1 = sig[order], f1[order]
        head = np.concatenate(([True], sig[1:] != sig[:-1]))
        lead = f1[head][np.cumsum(head) - 1]
        tied = lead != f1
        ties = np.unique(np.stack((lead[tied], f1[tied]), 1), axis=0) if tied.any() else np.empty((0, 2), np.int64)
        pair = mix(ties[:, 0].view(np.uint64) * np.uint64(3) ^ mix(ties[:, 1].copy().view(np.uint64))).view(np.int64) if len(ties) else np.empty(0, np.int64)
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate((sig[head], pair, pair))), pa.array(np.concatenate((f1[head], ties[:, 0], ties[:, 1])))], names=["sig", "f1"])

    sign = signatures_for(num, den, exact)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sigs, ids, held = [], [], 0
        for batch in batches:
            for x in _texts(batch.column("text")):
                tokens = shingle_set(x, width)
                if not tokens.size:
                    continue
                s = sign(tokens)
                sigs.append(s)
                ids.append(np.full(s.size, set_fingerprint(tokens)[0]))
                held += s.size
                if held >= 8 * ENTRIES:
                    yield flush(np.concatenate(sigs), np.concatenate(ids))
                    sigs, ids, held = [], [], 0
        if held:
            yield flush(np.concatenate(sigs), np.concatenate(ids))

    return docs.select("text").mapInArrow(run, "sig bigint, f1 bigint")


def _stars(entries: DataFrame) -> DataFrame:
    """Edges from each set to the least set of each signature; a signature's run streams by, however long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last = None
        for batch in batches:
            sig, f1 = (batch.column(i).to_numpy() for i in (0, 1))
            if not sig.size:
                continue
            head = np.concatenate(([True], sig[1:] != sig[:-1]))
            spot = np.cumsum(head) - 1
            leads = f1[head].copy()
            if last is not None and last[0] == sig[0]:
                leads[0] = last[1]
            lead = leads[spot]
            last = (sig[-1], lead[-1])
            pair = np.unique(np.stack((lead, f1), 1)[lead != f1], axis=0)
            yield pa.RecordBatch.from_arrays([pa.array(pair[:, 0]), pa.array(pair[:, 1])], names=["a", "b"])

    dealt = entries.repartition("sig").sortWithinPartitions("sig", "f1").select("sig", "f1")
    return dealt.mapInArrow(run, "a bigint, b bigint")


def _ranges(start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """The numbers of all half-open ranges, one after the other."""
    size = end - start
    return np.arange(size.sum()) + np.repeat(start - np.concatenate(([0], np.cumsum(size)[:-1])), size) if size.size else np.empty(0, np.int64)


class Cell:
    """Sets of one cell with their index lists; side tells which of two blocks a set is from, or nothing."""

    POSITION_BLOCK = 32

    def __init__(self, sets: list[np.ndarray], sides: np.ndarray | None, num: int, den: int):
        self.n = np.array([s.size for s in sets])
        self.sides, self.num, self.den = sides, num, den
        flat = np.concatenate(sets)
        owner = np.repeat(np.arange(len(sets)), self.n)
        ids, inverse, count = np.unique(flat, return_inverse=True, return_counts=True)
        rank = np.empty(ids.size, np.int64)
        rank[np.lexsort((ids, count))] = np.arange(ids.size)  # rare tokens first
        token = rank[inverse]
        order = np.lexsort((token, owner))
        owner, self.token = owner[order], token[order]
        self.start = np.concatenate(([0], np.cumsum(self.n)))
        place = np.arange(owner.size) - self.start[owner]
        by = np.lexsort((place, self.token))
        self.list_owner, list_place = owner[by], place[by]
        self.at = np.concatenate(([0], np.cumsum(np.bincount(self.token, minlength=ids.size))))
        # Blocks of a list: where each begins and ends, its smallest and largest set, and the most tokens that any of its sets has left.
        blocks = -(-np.diff(self.at) // self.POSITION_BLOCK)
        self.first = np.concatenate(([0], np.cumsum(blocks)))
        step = _ranges(np.zeros(blocks.size, np.int64), blocks) * self.POSITION_BLOCK
        self.begin = np.repeat(self.at[:-1], blocks) + step
        self.end = np.minimum(self.begin + self.POSITION_BLOCK, np.repeat(self.at[1:], blocks))
        m = self.n[self.list_owner]
        self.smallest, self.largest = np.minimum.reduceat(m, self.begin), np.maximum.reduceat(m, self.begin)
        self.rest = np.maximum.reduceat(m - list_place, self.begin)
        self.mark = np.zeros(ids.size, bool)

    def set(self, r: int) -> np.ndarray:
        return self.token[self.start[r] : self.start[r + 1]]

    def need(self, n, m):
        """Least overlap of sets of n and m tokens at the threshold."""
        return -(-self.num * (n + m) // (self.num + self.den))

    def room(self, n: int) -> int:
        """In how many tokens a set may differ from one of n tokens that was probed, to take over its answers."""
        return 3 + n // 16

    def reach(self, r: int) -> tuple[np.ndarray, np.ndarray]:
        """(sets, overlaps with r): all that a set which differs from r in room tokens at most, r included, can be similar to."""
        mine, n = self.set(r), int(self.n[r])
        room = self.room(n)
        least_n, most_n = max(1, n - room), n + room
        least, most = max(1, -(-self.num * least_n // self.den)), self.den * most_n // self.num
        must = lambda m: np.maximum(self.need(least_n, m) - room, 1)
        prefix = mine[: n - int(must(least)) + 1]
        i = np.flatnonzero(self.at[prefix + 1] - self.at[prefix] > 1)
        blocks = _ranges(self.first[prefix[i]], self.first[prefix[i] + 1])
        i = np.repeat(i, self.first[prefix[i] + 1] - self.first[prefix[i]])
        open_ = (self.largest[blocks] >= least) & (self.smallest[blocks] <= most)
        open_ &= np.minimum(n - i, self.rest[blocks]) >= must(np.maximum(self.smallest[blocks], least))
        blocks = blocks[open_]
        found = np.unique(self.list_owner[_ranges(self.begin[blocks], self.end[blocks])])
        found = found[(found != r) & (self.n[found] >= least) & (self.n[found] <= most)]
        if not found.size:
            return found, found
        self.mark[mine] = True
        hit = self.mark[self.token[_ranges(self.start[found], self.start[found + 1])]]
        self.mark[mine] = False
        ends = np.cumsum(self.n[found])
        sums = np.concatenate(([0], np.cumsum(hit)))
        overlap = sums[ends] - sums[ends - self.n[found]]
        near = overlap >= must(self.n[found])
        return np.append(found[near], r), np.append(overlap[near], n)

    def _held(self, tokens: np.ndarray) -> np.ndarray:
        """How many of the tokens each set has, from their lists."""
        return np.bincount(self.list_owner[_ranges(self.at[tokens], self.at[tokens + 1])], minlength=self.n.size)

    def answers(self) -> Iterator[tuple[int, np.ndarray]]:
        """(r, similar sets) for each set r, r not among them."""
        lead, found, overlap = None, None, None
        # Sets with the same common tokens come one after the other.
        for r in sorted(range(self.n.size), key=lambda r: (self.token[self.start[r + 1] - 1], self.token[self.start[r] + self.n[r] // 2], self.n[r])):
            mine, here = self.set(r), overlap
            if lead is not None and abs(int(self.n[r] - self.n[lead])) <= self.room(int(self.n[lead])):
                theirs = self.set(lead)
                new, old = np.setdiff1d(mine, theirs, assume_unique=True), np.setdiff1d(theirs, mine, assume_unique=True)
                if new.size + old.size <= self.room(theirs.size):
                    here = overlap + (self._held(new) - self._held(old))[found] if found.size else overlap
                else:
                    here = None
            else:
                here = None
            if here is None:
                lead = r
                found, overlap = self.reach(r)
                here = overlap
            ok = (here * self.den >= self.num * (self.n[r] + self.n[found] - here)) & (found != r)
            if self.sides is not None:
                ok &= self.sides[found] != self.sides[r]
            yield r, found[ok]


def join_cell(ids: np.ndarray, sets: list[np.ndarray], copies: np.ndarray, sides: np.ndarray | None, num: int, den: int) -> tuple[list, list]:
    """Forest links (a, b), and (id, number of documents it is linked with here)."""
    cell = Cell(sets, sides, num, den)
    label = np.arange(len(sets))
    links, degree = [], []
    for r, found in cell.answers():
        if not found.size:
            continue
        degree.append((int(ids[r]), int(copies[found].sum())))
        others, first = np.unique(label[found], return_index=True)
        for lab, at in zip(others.tolist(), found[first].tolist()):
            if lab != label[r]:
                links.append((int(ids[r]), int(ids[at])))
                keep, drop = min(lab, label[r]), max(lab, label[r])
                label[label == drop] = keep
    return links, degree


def _packed(rows: DataFrame, width: int) -> DataFrame:
    """rows(cluster, f1, copies, blocks, mine, text) with the sorted set as bytes in place of the text; rows whose text is another's go."""
    kept = ("cluster", "f1", "copies", "blocks", "mine")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            f1 = batch.column("f1").to_pylist()
            sets = [shingle_set(x, width) for x in _texts(batch.column("text"))]
            # A row of the same id with another text belongs to another class.
            own = [i for i, t in enumerate(sets) if t.size and set_fingerprint(t)[0] == f1[i]]
            part = batch.select(list(kept)).take(pa.array(own, pa.int64()))
            yield pa.RecordBatch.from_arrays([*part.columns, pa.array([sets[i].tobytes() for i in own], pa.binary())], names=[*kept, "tokens"])

    return rows.select(*kept, "text").mapInArrow(run, "cluster bigint, f1 bigint, copies bigint, blocks int, mine int, tokens binary")


def _cells(rows: DataFrame, num: int, den: int) -> DataFrame:
    """rows(cluster, i, j, side, f1, copies, tokens) in order of (cluster, i, j, f1) -> (a, b, links) of classes told by f1."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held, cross = None, [], False

        def close() -> pa.RecordBatch | None:
            if len(held) < 2 or (cross and len({h[2] for h in held}) < 2):
                return None
            ids, copies, sides, sets = (list(c) for c in zip(*held))
            links, degree = join_cell(np.array(ids), sets, np.array(copies), np.array(sides) if cross else None, num, den)
            a, b, d = [x for x, _ in links] + [x for x, _ in degree], [y for _, y in links] + [None] * len(degree), [None] * len(links) + [y for _, y in degree]
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(d, pa.int64())], names=["a", "b", "links"])

        for batch in batches:
            get = {name: batch.column(name).to_pylist() for name in ("cluster", "i", "j", "side", "f1", "copies", "tokens")}
            for at, tokens in enumerate(get["tokens"]):
                now = (get["cluster"][at], get["i"][at], get["j"][at])
                if now != key:
                    if (done := close()) is not None:
                        yield done
                    key, held, cross = now, [], now[1] != now[2]
                # Repeated rows of a class stand here once.
                if not (held and held[-1][0] == get["f1"][at]):
                    held.append((get["f1"][at], get["copies"][at], get["side"][at], np.frombuffer(tokens, np.uint64)))
        if (done := close()) is not None:
            yield done

    return rows.mapInArrow(run, "a bigint, b bigint, links bigint")


def similarity_components(docs: DataFrame, width: int = 3, numerator: int = 9, denominator: int = 10, id_col: str = "doc_id", text_col: str = "text", exact: bool = False) -> DataFrame:
    """One row a row of docs: doc_id, n_shingles, component_id, n_links.

    A text's words are its runs of non-space characters, A-Z lower-cased; its
    set has the distinct runs of width words, or all of them as one if there are
    fewer. Two documents are linked if denominator * intersection >= numerator *
    union. At thresholds of 15/17 and more every such pair is found; below, a
    pair at the threshold is missed with a probability of MAX_MISS at most, and
    a more similar one more rarely, unless other links tie the two. exact=True
    finds every pair at any threshold, at the price of larger clusters. component_id is the smallest doc_id that links reach; n_links counts
    the documents linked with this one.

    Null or blank texts have empty sets and are linked with nothing. Each row
    answers for its own text, also where rows repeat an id. Rows without an id
    get a null component and link nothing. Equal texts are linked (similarity 1). Extra columns are ignored;
    an empty table gives an empty one. Shingles are compared by 64 bits of hash.
    """
    num, den = numerator, denominator
    rows = pick(docs, doc_id=id_col, text=text_col).withColumn("doc_id", F.col("doc_id").cast("bigint"))
    sets = cut(_sets(rows, width))
    live = sets.where("n > 0 and doc_id is not null")
    classes = live.groupBy("f1", "f2", "n").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies"))

    clusters = cut(connected_components(_stars(_entries(rows.where("doc_id is not null"), width, num, den, exact))).components)
    ids = clusters.select(F.col("vertex").alias("f1"), F.col("component").alias("cluster"))
    members = cut(classes.join(ids, "f1").select("rep", "copies", "n", "cluster", "f1", "f2"))
    weight = members.groupBy("cluster").agg(F.sum("n").alias("tokens"), F.count(F.lit(1)).alias("sets"))
    shared = F.least(F.ceil(F.col("sets") / SPLIT_SETS), F.lit(SPLIT_BLOCKS).cast("long"))
    blocks = F.greatest(F.ceil(F.col("tokens") / BLOCK_TOKENS), F.ceil(F.col("sets") / BLOCK_SETS), shared).cast("int")
    dealt = members.join(weight.where("sets > 1").select("cluster", blocks.alias("blocks")), "cluster")
    dealt = dealt.withColumn("mine", F.pmod(F.xxhash64(F.lit(5), "f1"), F.col("blocks")).cast("int"))
    packed = _packed(rows.join(dealt.withColumn("doc_id", F.col("rep")), "doc_id"), width)
    other = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))
    cells = packed.select("cluster", "f1", "copies", "tokens", "mine", other.alias("other"))
    cells = cells.select("cluster", F.least("mine", "other").alias("i"), F.greatest("mine", "other").alias("j"), F.col("mine").alias("side"), "f1", "copies", "tokens")
    cells = cells.repartition("cluster", "i", "j").sortWithinPartitions("cluster", "i", "j", "f1")
    found = cut(_cells(cells, num, den))

    # Classes are told by their hash, as rows of one id may belong to several; a component's label is its least id.
    linked = connected_components(found.where("b is not null").select("a", "b")).components.withColumnRenamed("vertex", "f1")
    least = linked.join(classes.select("f1", "rep"), "f1").groupBy("component").agg(F.min("rep").alias("least"))
    linked = linked.join(least, "component").select("f1", "least")
    degree = found.where("b is null").groupBy("a").agg(F.sum("links").alias("more"))
    about = classes.join(linked, "f1", "left").join(degree.withColumnRenamed("a", "f1"), "f1", "left")
    about = about.select("f1", "f2", "n", F.coalesce("least", "rep").alias("c"), (F.col("copies") - 1 + F.coalesce("more", F.lit(0).cast("long"))).alias("k"))
    out = sets.join(about, ["f1", "f2", "n"], "left")
    mine = F.col("doc_id").isNotNull()
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.when(mine, F.coalesce("c", "doc_id")).alias("component_id"), F.when(mine, F.coalesce("k", F.lit(0).cast("long"))).otherwise(F.lit(0).cast("long")).alias("n_links"))


OP6_SQL = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
g AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 3 THEN list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i:i+2], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM w),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
p AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM g AS x JOIN g AS y ON x.s = y.s AND x.doc_id <> y.doc_id GROUP BY x.doc_id, y.doc_id),
e AS (SELECT a, b FROM p JOIN n AS na ON na.doc_id = a JOIN n AS nb ON nb.doc_id = b WHERE 100 * c >= 90 * (na.n + nb.n - c)),
cc(id, label) USING KEY (id) AS (
  SELECT a AS id, least(a, min(b)) AS label FROM e GROUP BY a
  UNION
  SELECT e.b AS id, min(c.label) AS label FROM cc AS c JOIN e ON e.a = c.id JOIN recurring.cc AS r ON r.id = e.b WHERE c.label < r.label GROUP BY e.b),
k AS (SELECT a, count(*) AS links FROM e GROUP BY a)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, CAST(coalesce(cc.label, d.doc_id) AS BIGINT) AS component_id, coalesce(k.links, 0) AS n_links
FROM documents AS d LEFT JOIN n ON n.doc_id = d.doc_id LEFT JOIN cc ON cc.id = d.doc_id LEFT JOIN k ON k.a = d.doc_id
"""


def op6_ngram_join(spark, sf_dir: str) -> DataFrame:
    return similarity_components(read(spark, sf_dir, "documents"))


