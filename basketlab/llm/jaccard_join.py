"""N-gram Jaccard self-join by T-occurrence search.

What is returned: classes of documents linked by word-shingle sets of Jaccard similarity at least
`num/den`. Defined cases: a document of fewer than `k` words has its whole word sequence as its only
shingle; an empty or null text has no shingles, links with nothing and is its own class; a null id gives
a row with a null class and never links; rows that repeat an id each get a row and share its class; an
empty table gives no rows; columns beyond id and text are not read.

Plan
1. Hash exchange: each block learns how many documents hold each of its shingles. A document whose rare
   shingles (held by nobody else) are more than similarity allows can have no partner and leaves here.
2. Copies of one set collapse to the smallest id.
3. Remaining sets post their rarest shingles (as many as a partner cannot all lack). Sets that meet in a
   list, directly or by a chain, form a cell; every link lies inside a cell.
4. In a cell, the T-occurrence search: inverted lists of all shingles, the short ones heap-merged, the
   long ones probed by bisection (DivideSkip). A set found linked to the first set of its cell needs no
   search of its own: each link has an end outside that class, and that end searches the whole cell.
   A cell over the token bound is dealt to shards; its unlinked sets are then searched in the shards that
   hold a set they meet in a list, so a set travels at most once for each set that it meets.
5. Components of the links found.
"""

from __future__ import annotations

import heapq
import math
import uuid
from bisect import bisect_left
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab.llm.components import components
from basketlab.llm.exchange import Block, ask, expand, grouped, make_blocks, n_ranges, pack40, reduce_ranges, rejoin, split_ranges, squeeze, to_batches, unpack40, arrow_schema
from basketlab.llm.textkit import U64, Words, binary_parts, mix, slices, windows
from basketlab.runtime import Stage, release, ship

SHARD_TOKENS = 16_000


def shingle_sets(buf: np.ndarray, offs: np.ndarray, k: int) -> list[np.ndarray]:
    """Ascending distinct shingle hashes of each document."""
    w = Words(buf, offs, lower=True)
    g = windows(w.hash, k)
    out = []
    for a, b in zip(w.at[:-1], w.at[1:], strict=True):
        n = b - a
        if n >= k:
            out.append(np.unique(g[a : b - k + 1]))
        elif n:
            out.append(mix(windows(w.hash[a:b], int(n)) + U64(n)))
        else:
            out.append(np.zeros(0, U64))
    return out


def needed(n: int, num: int, den: int) -> int:
    """Least overlap of a set of n with any partner."""
    return -(-num * n // den)


def linked(common: int, n: int, m: int, num: int, den: int) -> bool:
    return common > 0 and den * common >= num * (n + m - common)


class InvertedIndex:
    """Inverted lists over the sets of a cell; lists hold positions in ascending order."""

    MU = 0.0085

    def __init__(self, ids: list[int], sets: list[np.ndarray], num: int, den: int) -> None:
        self.ids, self.sizes, self.num, self.den = ids, [len(s) for s in sets], num, den
        self.lists: dict[int, list[int]] = defaultdict(list)
        for i, s in enumerate(sets):
            for t in s.tolist():
                self.lists[t].append(i)

    def search(self, tokens: np.ndarray) -> list[int]:
        """Positions of all sets linked with a set of these tokens."""
        n = len(tokens)
        found = [self.lists[t] for t in tokens.tolist() if t in self.lists]
        floor = needed(n, self.num, self.den)
        if len(found) < floor or not n:
            return []
        found.sort(key=len)
        longest = len(found[-1])
        n_long = min(floor - 1, int(floor / (self.MU * math.log2(longest + 1) + 1)))
        cut = len(found) - n_long
        short, long = found[:cut], found[cut:]
        enough = floor - n_long
        out, count, last = [], 0, -1
        for p in heapq.merge(*short):
            if p == last:
                count += 1
                continue
            if count >= enough and self._probe(last, count, n, long):
                out.append(last)
            last, count = p, 1
        if count >= enough and self._probe(last, count, n, long):
            out.append(last)
        return out

    def _probe(self, p: int, count: int, n: int, long: list[list[int]]) -> bool:
        m = self.sizes[p]
        need = max(1, -(-self.num * (n + m) // (self.num + self.den)))
        left = len(long)
        if min(n, m) < need:
            return False
        for lst in long:
            if count >= need:
                break
            if count + left < need:
                return False
            left -= 1
            i = bisect_left(lst, p)
            count += i < len(lst) and lst[i] == p
        return count >= need


def cell_links(ids: list[int], sets: list[np.ndarray], num: int, den: int) -> Iterator[tuple[int, int]]:
    """Links that connect a cell just as all its links do."""
    index = InvertedIndex(ids, sets, num, den)
    group = list(range(len(ids)))

    def root(i: int) -> int:
        while group[i] != i:
            group[i] = group[group[i]]
            i = group[i]
        return i

    # order: largest sets of meeting tokens first would help nothing; the first set absorbs its class
    for i in range(len(ids)):
        if i and root(i) == root(0):
            continue
        for j in index.search(sets[i]):
            a, b = root(i), root(j)
            if a != b:
                group[max(a, b)] = min(a, b)
                yield ids[i], ids[j]


def _row_classes(spark: SparkSession, docs: DataFrame, id_col: str, text_col: str, k: int, num: int, den: int, unite_ids: bool) -> tuple[Stage, Stage]:
    """Staged (id, node, copy, n, class) of every row with an id, and staged (class, id, copy) of the first row of each class of several.

    A node is a row: its block and its place in it. copy is Spark's hash of the text, so that (id, copy) finds the row again.
    With unite_ids the rows of one id are one document.
    """
    ship(spark)
    num, den = num // math.gcd(num, den), den // math.gcd(num, den)
    blocks = make_blocks(spark, docs, id_col, text_col, "jac-blocks")
    ranges = n_ranges(blocks.df, 0.17)

    def sets_of(block: Block) -> Iterator[tuple[int, np.ndarray]]:
        for i, _, buf, offs in block.pieces():
            for d, s in enumerate(shingle_sets(buf, offs, k)):
                yield i + d, s

    def asks(block: Block) -> Iterator[tuple]:
        every = [s for _, s in sets_of(block) if len(s)]
        if not every:
            return
        keys, n = np.unique(np.concatenate(every), return_counts=True)
        n = np.minimum(n, 255).astype(np.uint8)
        for r, a, b in split_ranges(keys, ranges):
            yield r, pack40(keys[a:b]), squeeze(n[a:b])

    def tell(rows: list[dict]) -> list[bytes]:
        keys = [unpack40(r["keys"]) for r in rows]
        counts = np.concatenate([expand(r["extra"]) for r in rows]).astype(np.int64)
        _, inverse = np.unique(np.concatenate(keys), return_inverse=True)
        total = np.bincount(inverse, counts)[inverse]
        rank = np.minimum(np.log2(total), 255).astype(np.uint8)  # 0: nobody else holds it
        cuts = np.cumsum([len(x) for x in keys])[:-1]
        return [squeeze(x) for x in np.split(rank, cuts)]

    told = Stage(spark, reduce_ranges(ask(blocks.df, asks), tell), "jac-df", arrow_rows=16)
    release(spark)

    def survivors(block: Block, got: dict[str, list[bytes]]) -> Iterator[tuple]:
        import hashlib

        every = list(sets_of(block))
        keys = np.unique(np.concatenate([s for _, s in every] or [np.zeros(0, U64)]))
        rank = np.concatenate([expand(b) for b in got["df"]] or [np.zeros(0, np.uint8)])
        first = (block.number >> 32 << 40) + ((block.number & 0xFFFFFFFF) << 20)
        for d, s in every:
            n = len(s)
            copy = xxhash.xxh64_intdigest(block.buf[block.offs[d] : block.offs[d + 1]].tobytes(), 42)
            row = (int(block.ids[d]), first + d, copy - (copy >> 63 << 64), n, None, None, None)
            if n:
                of = rank[np.searchsorted(keys, s)]
                p = n - needed(n, num, den) + 1
                if np.count_nonzero(of == 0) < p:
                    order = np.lexsort((s, of))[:p]
                    order = order[of[order] > 0]
                    row = (*row[:4], hashlib.blake2b(s.tobytes(), digest_size=16).digest(), s.tobytes(), s[order].tobytes())
            yield row

    kept = Stage(spark, rejoin(blocks.df, {"df": told.df}, survivors, "id long, node long, copy long, n long, digest binary, tokens binary, prefix binary"), "jac-sets", arrow_rows=16)
    blocks.drop(), told.drop()
    release(spark)

    # copies of one set
    classes = Stage(spark, kept.df.where("digest is not null").groupBy("digest").agg(F.min("node").alias("rep"), F.count("*").alias("copies")), "jac-classes")

    def postings(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            raw, offs = binary_parts(b.column(1))
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(b.column(0).to_numpy(), np.diff(offs) // 8), pa.int64()), pa.array(np.frombuffer(raw.tobytes(), np.int64), pa.int64())], names=["node", "tok"])

    first = kept.df.where("digest is not null").select("node", "prefix").join(classes.df.select(F.col("rep").alias("node")), "node", "left_semi")
    posts = Stage(spark, first.mapInArrow(postings, "node long, tok long"), "jac-post", arrow_rows=1000)
    lists = posts.df.groupBy("tok").agg(F.min("node").alias("low"), F.count("*").alias("n")).where("n > 1").drop("n")
    meets = posts.df.join(lists, "tok").where("node != low").select(F.col("node").alias("a"), F.col("low").alias("b")).distinct()
    cells = components(spark, meets, "jac-cell")

    # where each set goes is settled on narrow rows; the tokens follow once
    sized = kept.df.select("node", "n").join(cells.df.select("node", F.col("comp").alias("cell")), "node")
    heavy = sized.groupBy("cell").agg(F.sum("n").alias("total")).where(F.col("total") > SHARD_TOKENS)
    shards = F.greatest(F.ceil(F.coalesce("total", F.lit(0)) / SHARD_TOKENS).cast("int"), F.lit(1))
    place = Stage(spark, sized.join(heavy, "cell", "left").select("node", "cell", shards.alias("shards")).withColumn("shard", F.pmod(F.xxhash64("node"), F.col("shards")).cast("int")), "jac-place")
    dealt = Stage(spark, kept.df.select("node", "tokens").join(place.df, "node"), "jac-dealt")
    cells.drop()
    release(spark)
    members = dealt.df.withColumn("role", F.when(F.col("node") == F.col("cell"), -1).otherwise(0)).where("role = 0 or shards = 1")
    leaders = dealt.df.where("shards > 1 and node = cell").drop("shard").select("*", F.explode(F.sequence(F.lit(0), F.col("shards") - 1)).alias("shard"), F.lit(-1).alias("role"))
    cols = ["cell", "shards", "shard", "role", "node", "tokens"]

    def star(rows: Iterator[dict]) -> Iterator[tuple]:
        held = list(rows)
        ids = [r["node"] for r in held]
        sets = [np.frombuffer(r["tokens"], U64) for r in held]
        if held[0]["shards"] == 1:
            for a, b in cell_links(ids, sets, num, den):
                yield a, b, None, None
            return
        hit = {j for j in InvertedIndex(ids, sets, num, den).search(sets[0])}
        for j in range(1, len(ids)):
            if j in hit:
                yield ids[0], ids[j], None, None
            else:
                yield ids[j], None, held[0]["cell"], held[j]["tokens"]

    stars = Stage(spark, grouped(members.select(*cols).unionByName(leaders.select(*cols)), ["cell", "shard"], ["role", "node"], star, "a long, b long, cell long, tokens binary"), "jac-star", arrow_rows=500)
    # a set that is not linked to its cell's first one is searched in those shards that hold a set it meets in a list
    homes = posts.df.join(place.df.where("shards > 1"), "node").select("tok", "shard").distinct()
    open_ = stars.df.where("b is null").select(F.col("a").alias("node"), "cell")
    reach = open_.join(posts.df, "node").join(homes, "tok").select("node", "shard").distinct()
    queries = stars.df.where("b is null").select(F.col("a").alias("node"), "cell", "tokens").join(reach, "node").select("cell", "shard", F.lit(1).alias("role"), "node", "tokens")
    inside = dealt.df.where("shards > 1").select("cell", "shard", F.lit(0).alias("role"), "node", "tokens")

    def probe(rows: Iterator[dict]) -> Iterator[tuple]:
        ids, sets, index = [], [], None
        for r in rows:
            if r["role"] == 0:
                ids.append(r["node"]), sets.append(np.frombuffer(r["tokens"], U64))
                continue
            index = index or InvertedIndex(ids, sets, num, den)
            for j in index.search(np.frombuffer(r["tokens"], U64)):
                if ids[j] != r["node"]:
                    yield r["node"], ids[j]

    more = grouped(inside.unionByName(queries), ["cell", "shard"], ["role", "node"], probe, "a long, b long")
    links = Stage(spark, stars.df.where("b is not null").select("a", "b").unionByName(more), "jac-links", arrow_rows=500)
    edges = links.df
    if unite_ids:
        # rows of one id stand together whatever their texts
        rep = kept.df.select("id", "node", "digest").join(classes.df.select("digest", "rep"), "digest", "left").select("id", F.coalesce("rep", "node").alias("b"))
        shared = kept.df.groupBy("id").agg(F.count("*").alias("rows")).where("rows > 1").select("id")
        several = rep.join(shared, "id")
        edges = edges.unionByName(several.join(several.groupBy("id").agg(F.min("b").alias("a")), "id").where("a != b").select("a", "b"))
    comps = components(spark, edges, "jac-comp")

    many = classes.df.where("copies > 1")
    body = kept.df.select("id", "node", "copy", "n", "digest").join(many.select("digest", "rep"), "digest", "left")
    body = body.join(comps.df.withColumnRenamed("node", "of"), F.coalesce("rep", "node") == F.col("of"), "left")
    rows = Stage(spark, body.select("id", "node", "copy", "n", F.coalesce("comp", "rep").alias("class")), "jac-rows")
    low = rows.df.where("class is not null").groupBy("class").agg(F.min(F.struct("id", "copy")).alias("x")).select("class", "x.*")
    firsts = Stage(spark, low, "jac-firsts")
    for s in (kept, classes, posts, place, dealt, stars, links, comps):
        s.drop()
    release(spark)
    return rows, firsts


def jaccard_classes(spark: SparkSession, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """(id_col, n_shingles, component_id), one row per row of docs. See the module text for the cases."""
    rows, firsts = _row_classes(spark, docs, id_col, text_col, k, num, den, True)
    out = rows.df.join(firsts.df.select("class", F.col("id").alias("low")), "class", "left")
    out = out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.coalesce("low", "id").alias("component_id"))
    if dict(docs.dtypes)[id_col] != "bigint":
        out = out.withColumn(id_col, F.col(id_col).cast(dict(docs.dtypes)[id_col]))
    out = out.unionByName(_null_ids(docs, id_col, text_col, k).select(id_col, "n_shingles", F.lit(None).cast("long").alias("component_id")))
    result = Stage(spark, out, "jac-result", arrow_rows=500)
    rows.drop(), firsts.drop()
    release(spark)
    return result.df


def keep_one(spark: SparkSession, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """Of each class of linked rows the one with the smallest id, all columns untouched.

    Rows are judged one by one, so different texts under one id stand for themselves; of rows equal in id and
    text the smallest stays, and rows without an id stay. Narrow verdicts go to the rows: each text is
    shuffled once.
    """
    rows, firsts = _row_classes(spark, docs, id_col, text_col, k, num, den, False)
    both = rows.df.alias("r").join(firsts.df.alias("f"), F.col("r.class") == F.col("f.class"), "left").where("f.id is null or (r.id = f.id and r.copy = f.copy)")
    of, copy, mark = (f"{n}_{uuid.uuid4().hex}" for n in ("of", "copy", "mark"))
    keep = Stage(spark, both.select(F.col("r.id").alias(of), F.col("r.copy").alias(copy)).distinct(), "jac-keep")
    rows.drop(), firsts.drop()
    release(spark)
    named = docs.where(F.col(id_col).isNotNull()).withColumn(mark, F.xxhash64(F.coalesce(F.col(text_col).cast("string"), F.lit(""))))
    # always a merge join: the plan, and what it shuffles, is the same at every size, and its order serves the aggregate
    met = named.join(keep.df.hint("merge"), (F.col(id_col).cast("long") == F.col(of)) & (F.col(mark) == F.col(copy)))
    ordered = [F.col(c) for c, t in docs.dtypes if "map<" not in t and "variant" not in t]
    one = met.groupBy(id_col, mark).agg(F.min_by(F.struct(*docs.columns), F.struct(*ordered)).alias(copy)).select(f"{copy}.*")
    return one.unionByName(docs.where(F.col(id_col).isNull()))


def _null_ids(docs: DataFrame, id_col: str, text_col: str, k: int) -> DataFrame:
    schema = arrow_schema("n_shingles long")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            buf, offs = binary_parts(b.column(0))
            for i, j in slices(buf, offs):
                yield from to_batches(((len(s),) for s in shingle_sets(buf[offs[i] : offs[j]], offs[i : j + 1] - offs[i], k)), schema)

    return docs.where(F.col(id_col).isNull()).select(F.col(text_col).cast("string")).mapInArrow(run, "n_shingles long").select(F.lit(None).cast(dict(docs.dtypes)[id_col]).alias(id_col), "n_shingles")


def op4_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_classes(spark, spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
s AS (
  SELECT doc_id, list_distinct(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')]
    ELSE list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i+4], ' ')) END) AS sh FROM w),
n AS (SELECT doc_id, len(sh)::BIGINT AS n_shingles FROM s),
e AS (SELECT doc_id, hash(x) AS h FROM (SELECT doc_id, unnest(sh) AS x FROM s)),
common AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM e a JOIN e b ON a.h = b.h AND a.doc_id <> b.doc_id GROUP BY 1, 2),
link AS (SELECT a, b FROM common JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 80 * (x.n_shingles + y.n_shingles - c)),
reach AS (SELECT doc_id AS node, doc_id AS r FROM n UNION SELECT reach.node, link.b FROM reach JOIN link ON link.a = reach.r)
SELECT n.doc_id, n.n_shingles, min(r) AS component_id FROM n JOIN reach ON reach.node = n.doc_id GROUP BY ALL
"""
