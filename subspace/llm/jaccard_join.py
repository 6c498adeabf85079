"""N-gram Jaccard self-join of texts by MinHash banding.

Texts are compared as sets of word 5-grams (lower-cased words of letters, digits and underscore; a
text of one to four words has its whole word sequence as its only n-gram). Two texts are linked if
the Jaccard similarity of their full sets is 0.8 or more.

1. Equal texts are one class (128-bit digest of the text); everything below works on classes.
2. A class gets a MinHash signature cut into bands. ``choose_bands`` takes the longest bands for
   which the asked recall at the threshold is reached within a number of hash functions. Shuffled on
   band hashes, classes that share a band form a bucket.
3. Full n-gram sets are compared for the pairs that share a bucket, each pair in one place. For that, the home of a
   class is the largest bucket of its own or of a class it shares one with; the classes of one home are cut into blocks of
   bounded members and bytes.
   Pairs of one block are compared with each other. Of two blocks that meet in buckets, those members meet that share such a
   bucket with the other block. So the work follows the pairs that share a bucket, also where buckets chain
   unrelated texts together without end, and a large group of copies is spread over many pairs of blocks. No pairs are
   emitted: a comparison returns for each class its number of links and a root of the verified links. Nothing is capped.
4. Components of the verified links are the final classes.

A text's number of links counts documents: its copies, and all documents of the classes linked to
it. Texts without a word are linked to nothing but have a class of their own; a null text is such a
text. A null ``doc_id`` is allowed. Rows of equal id and text are copies of each other. The
class id is the smallest ``doc_id`` of the class, null where all are; as ids may be null or repeat, only the
class's key names it: the digest of its first text, by smallest ``doc_id`` (nulls last), then digest. Words are hashed to 64 bits, and so are
n-grams: a chance equality within a pair of texts is too rare to matter. Extra columns are not
looked at.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subspace.llm.arrow_rows import RowBuffer, pieces
from subspace.llm.components import components
from subspace.runtime import ship, stage

NGRAM, THRESHOLD = 5, 0.8
RECALL, MOST_HASHES = 0.9999, 128
#: Text bytes and members of a block, beyond which a home is cut into several.
BLOCK_BYTES, BLOCK_MEMBERS = 4 << 20, 128
#: Pairs of classes (each counted in every common bucket) from which two blocks are compared whole.
DENSE_PAIRS = 2048
#: Text bytes that a comparing task gets on average.
TASK_BYTES = 2 << 20
#: Texts that may have an n-gram for it to be counted pair by pair; more common ones are counted by matrix products.
RARE = 24
#: Classes a task remembers so as not to sign a text twice.
SEEN_CLASSES = 200_000
WORD = re.compile(r"\w+")
KEPT_WORDS = 150_000
_MIX = np.uint64(0x9E3779B97F4A7C15)


def recall(similarity: float, bands: int, rows: int) -> float:
    """Chance that two sets of this similarity share a band."""
    return 1 - (1 - similarity**rows) ** bands


def choose_bands(threshold: float, target: float, most: int) -> tuple[int, int]:
    """Bands and rows: the longest bands that reach the target within ``most`` hash functions."""
    for rows in range(most, 0, -1):
        bands = max(1, int(np.ceil(np.log(1 - target) / np.log(1 - threshold**rows)))) if threshold < 1 else 1
        if bands * rows <= most:
            return bands, rows
    raise ValueError(f"{most} hash functions can't reach a recall of {target} at {threshold}")


class Shingler:
    """Sets of hashed word n-grams, with a bounded table of word hashes."""

    def __init__(self, n: int):
        self.n = n
        self.words: dict[str, int] = {}
        self.powers = np.array([pow(0x100000001B3, n - 1 - i, 1 << 64) for i in range(n)], np.uint64)

    def of(self, text: str | None) -> np.ndarray:
        """Sorted distinct hashes."""
        found = WORD.findall((text or "").lower())
        if not found:
            return np.empty(0, np.uint64)
        if len(self.words) > KEPT_WORDS:
            self.words.clear()
        table = self.words
        for word in set(found).difference(table):
            table[word] = xxhash.xxh64_intdigest(word)
        hashes = np.fromiter((table[w] for w in found), np.uint64, len(found))
        if len(found) < self.n:
            whole = hashes * self.powers[: len(found)]
            return _scramble(np.array([whole.sum(dtype=np.uint64) + np.uint64(len(found))]))
        sums = np.zeros(len(found) - self.n + 1, np.uint64)
        for i, power in enumerate(self.powers):
            sums += hashes[i : i + sums.size] * power
        sums = np.sort(_scramble(sums))
        return sums[np.r_[True, sums[1:] != sums[:-1]]]


@lru_cache(maxsize=2)
def shared_shingler(n: int) -> Shingler:
    """The shingler of this worker process; groups find its table of words filled."""
    return Shingler(n)


def _scramble(x: np.ndarray) -> np.ndarray:
    """Spread the bits of 64-bit values (a bijection)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def band_hashes(shingles: np.ndarray, bands: int, rows: int, keys: np.ndarray) -> np.ndarray:
    """One 64-bit hash for each band; the band's number is part of it."""
    least = np.full(bands * rows, np.iinfo(np.uint64).max)
    for start in range(0, shingles.size, 512):
        part = shingles[start : start + 512, None]
        # high bits of an odd multiple of scrambled values order them anew for each key
        np.minimum(least, ((part ^ keys[0]) * keys[1]).min(axis=0), out=least)
    table = _scramble(least).reshape(bands, rows)
    mixed = np.arange(1, bands + 1).astype(np.uint64) * _MIX
    for i in range(rows):
        mixed = _scramble(mixed ^ table[:, i]) * _MIX
    return mixed.view(np.int64)


def signature_keys(count: int, seed: int = 7) -> np.ndarray:
    raw = np.random.Philox(key=seed).random_raw(2 * count).astype(np.uint64).reshape(2, count)
    raw[1] |= np.uint64(1)
    return raw


def links_within(sets: list[np.ndarray], left: np.ndarray, right: np.ndarray, threshold: float) -> np.ndarray:
    """Boolean matrix: rows ``left``, columns ``right`` (indices into ``sets``), true where similar."""
    if len(sets) == 2:
        common = np.intersect1d(sets[0], sets[1], assume_unique=True).size
        similar = common > 0 and common / (sets[0].size + sets[1].size - common) >= threshold
        return np.array([[i == j or similar for j in right] for i in left], bool).reshape(len(left), len(right))
    sizes = np.array([s.size for s in sets])
    used = np.unique(np.r_[left, right])
    flat = np.concatenate([sets[i] for i in used]) if used.size else np.empty(0, np.uint64)
    owner = np.repeat(np.arange(used.size), sizes[used])
    values, column = np.unique(flat, return_inverse=True)
    shared = np.bincount(column, minlength=values.size) > 1
    number = np.cumsum(shared) - 1
    column, owner = number[column[shared[column]]], owner[shared[column]]
    places = np.searchsorted(used, left), np.searchsorted(used, right)
    order = np.argsort(column, kind="stable")
    column, owner = column[order], owner[order]
    members = np.bincount(column)
    rare = members[column] <= RARE if column.size else np.empty(0, bool)
    common = _common_rare(column[rare], owner[rare], used.size)[places[0]][:, places[1]].astype(np.float64)
    column, owner = column[~rare], owner[~rare]
    _, column = np.unique(column, return_inverse=True)
    width = max(256, (4 << 20) // max(1, used.size))
    for start in range(0, int(column[-1]) + 1 if column.size else 0, width):
        a, b = np.searchsorted(column, [start, start + width])
        dense = np.zeros((used.size, width), np.float32)
        dense[owner[a:b], column[a:b] - start] = 1
        common += dense[places[0]] @ dense[places[1]].T
    union = sizes[left][:, None] + sizes[right][None, :] - common
    return (common > 0) & (common / np.maximum(union, 1) >= threshold)


def _common_rare(column: np.ndarray, owner: np.ndarray, count: int) -> np.ndarray:
    """Numbers of common n-grams, counted pair by pair for n-grams that few texts have. Sorted by ``column``."""
    total = np.zeros(count * count, np.int32)
    for step in range(1, RARE):
        if column.size <= step:
            break
        same = column[step:] == column[:-step]
        if not same.any():
            break
        pairs, times = np.unique(owner[:-step][same] * count + owner[step:][same], return_counts=True)
        total[pairs] += times.astype(np.int32)
    total = total.reshape(count, count)
    return total + total.T + np.diag(np.bincount(owner, minlength=count))


def _roots(linked: np.ndarray, count: int, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Smallest index of each index's component under the links."""
    root = np.arange(count)
    rows, columns = np.nonzero(linked)
    a, b = left[rows], right[columns]
    while True:
        before = root.copy()
        low = np.minimum(root[a], root[b])
        np.minimum.at(root, a, low)
        np.minimum.at(root, b, low)
        root = root[root]
        if (root == before).all():
            return root


def text_classes(docs: DataFrame) -> DataFrame:
    """``key, doc_id``: rows with the digest of their text (that of a null text is that of an empty one)."""
    return docs.select(F.unhex(F.md5(F.coalesce(F.col("text"), F.lit("")).cast("binary"))).alias("key"), "doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text"))


def bucket_members(keyed: DataFrame, *, n: int, bands: int, rows: int) -> DataFrame:
    """``key, band, size`` of the buckets with several classes, each class once; ``size`` tells larger buckets from smaller ones."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler, keys, seen = Shingler(n), signature_keys(bands * rows), set()
        for batch in batches:
            for part in pieces(batch, "text"):
                names, hashes = [], []
                for key, text in zip(part.column(0).to_pylist(), part.column(1), strict=True):
                    if key in seen:  # copies of a text give the same row again
                        continue
                    if len(seen) >= SEEN_CLASSES:
                        seen.clear()
                    seen.add(key)
                    shingles = shingler.of(text.as_py())
                    if shingles.size:
                        names.append(key)
                        hashes.append(band_hashes(shingles, bands, rows, keys))
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(names) + 1) * bands, pa.int32()), pa.array(np.concatenate(hashes) if hashes else np.empty(0, np.int64)))
                yield pa.RecordBatch.from_arrays([pa.array(names, pa.binary()), lists], names=["key", "bands"])

    signed = keyed.select("key", "text").mapInArrow(run, "key binary, bands array<long>")
    posted = stage(signed, "minhash-bands").select("key", F.explode("bands").alias("band"))
    shared = posted.groupBy("band").agg(F.min("key").alias("low"), F.max("key").alias("top"), F.count("*").alias("size")).where("low < top").select("band", "size")
    shared = stage(shared, "shared-bands")  # so that both sides of the join are shuffled for it, and a hot band can be split
    return stage(posted.join(shared, "band").select("key", "band", "size").distinct(), "bucket-members")


def blocks_of(members: DataFrame, classes: DataFrame) -> DataFrame:
    """``key, first_id, copies, bytes, block`` of every class that is in a bucket."""
    largest = stage(members.groupBy("key").agg(F.max(F.struct("size", "band")).alias("home")), "largest-buckets")
    best = stage(members.join(largest.hint("merge"), "key").groupBy("band").agg(F.max("home").alias("home")), "best-homes")
    homes = members.select("key", "band").join(best.hint("merge"), "band").groupBy("key").agg(F.max("home").alias("home")).select("key", F.col("home.band").alias("home"))
    homes = homes.join(classes, "key")
    parts = F.greatest(F.ceil(F.sum("bytes") / BLOCK_BYTES), F.ceil(F.count("*") / BLOCK_MEMBERS)).cast("int")
    cuts = stage(homes.groupBy("home").agg(parts.alias("parts")), "home-blocks")
    # a chance equality of two blocks' numbers would make them one, with the same result
    block = F.xxhash64("home", F.pmod(F.xxhash64("key"), F.col("parts")))
    return stage(homes.join(cuts, "home").select("key", "first_id", "copies", "bytes", block.alias("block")), "blocks")


def meetings(members: DataFrame, blocks: DataFrame) -> DataFrame:
    """``key, block, low_block, high_block``: which classes take part in the comparison of which blocks.

    Buckets tell pairs of blocks apart by how many pairs of classes they have in common. Blocks with many meet as a whole, of others
    the classes that are in a common bucket; so the rows made stay few beside the comparisons they lead to."""
    met = stage(members.select("key", "band").join(blocks.select("key", "block").hint("merge"), "key"), "met")
    per = stage(met.groupBy("band", "block").agg(F.count("*").alias("classes")), "band-blocks")
    other = per.select("band", F.col("block").alias("high_block"), F.col("classes").alias("others"))
    shared = per.withColumnRenamed("block", "low_block").join(other, "band").where("low_block < high_block")
    shared = stage(shared.select("band", "low_block", "high_block", (F.col("classes") * F.col("others")).alias("pairs")), "block-pairs")
    weighed = stage(shared.groupBy("low_block", "high_block").agg(F.sum("pairs").alias("pairs")), "weighed-pairs")
    ends = F.explode(F.array("low_block", "high_block")).alias("block")
    whole = weighed.where(F.col("pairs") >= DENSE_PAIRS).select("low_block", "high_block", ends).join(blocks.select("block", "key"), "block")
    sparse = shared.join(weighed.where(F.col("pairs") < DENSE_PAIRS).select("low_block", "high_block"), ["low_block", "high_block"])
    some = sparse.select("band", "low_block", "high_block", ends).join(met, ["band", "block"])
    columns = ["key", "block", "low_block", "high_block"]
    own = blocks.select("key", "block", F.col("block").alias("low_block"), F.col("block").alias("high_block"))
    return stage(own.unionByName(whole.select(columns)).unionByName(some.select(columns).distinct()), "meetings")


def verified_links(members: DataFrame, *, n: int, threshold: float) -> DataFrame:
    """``key, links, root`` for ``key, text, weight, block, low_block, high_block``, in which the rows of a comparison follow
    each other in order of ``key``. One comparison is in memory at a time."""
    schema = pa.schema([("key", pa.binary()), ("links", pa.int64()), ("root", pa.binary())])

    def compare(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(held)
        keys = table["key"].to_pylist()
        if len(keys) < 2:
            return
        once = [i for i, k in enumerate(keys) if not i or k != keys[i - 1]]  # equal rows are one class
        table, keys = table.take(once), [keys[i] for i in once]
        shingler = shared_shingler(n)
        sets = [shingler.of(t.as_py()) for t in table["text"]]
        weight, block = table["weight"].to_numpy(), table["block"].to_numpy()
        low, high = table["low_block"][0].as_py(), table["high_block"][0].as_py()
        left, right = np.flatnonzero(block == low), np.flatnonzero(block == high)
        linked = links_within(sets, left, right, threshold)
        links = np.zeros(len(keys), np.int64)
        if low == high:
            np.fill_diagonal(linked, False)
        if not linked.any():
            return
        np.add.at(links, left, linked @ weight[right])
        if low != high:
            np.add.at(links, right, linked.T @ weight[left])
        some = np.flatnonzero(links)
        root = _roots(linked, len(keys), left, right)
        yield pa.RecordBatch.from_arrays([pa.array([keys[i] for i in some], pa.binary()), pa.array(links[some]), pa.array([keys[i] for i in root[some]], pa.binary())], schema=schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, current = [], None
        for batch in batches:
            if not batch.num_rows:
                continue
            ends = np.stack([batch.column("low_block").to_numpy(), batch.column("high_block").to_numpy()])
            starts = np.r_[0, np.flatnonzero((ends[:, 1:] != ends[:, :-1]).any(axis=0)) + 1, batch.num_rows]
            for a, b in zip(starts, starts[1:], strict=False):
                if current != (now := tuple(ends[:, a])) and held:
                    yield from compare(held)
                    held = []
                held.append(batch.slice(a, b - a))
                current = now
        if held:
            yield from compare(held)

    return members.select("key", "text", "weight", "block", "low_block", "high_block").mapInArrow(run, "key binary, links long, root binary")


def near_duplicates(docs: DataFrame, *, n: int = NGRAM, threshold: float = THRESHOLD, target: float = RECALL, most_hashes: int = MOST_HASHES) -> DataFrame:
    """``doc_id, class_id, links, text_key, class_key`` for every row of ``doc_id, text``."""
    spark = docs.sparkSession
    ship(spark)
    bands, rows = choose_bands(threshold, target, most_hashes)
    keyed = text_classes(docs)
    classes = keyed.groupBy("key").agg(F.min("doc_id").alias("first_id"), F.count("*").alias("copies"), F.max(F.octet_length("text")).cast("long").alias("bytes"))
    classes = stage(classes, "text-classes")
    members = bucket_members(keyed, n=n, bands=bands, rows=rows)
    blocks = blocks_of(members, classes)
    compared = meetings(members, blocks)

    # one row of each class brings the text: that of the smallest id, whose equal rows the comparison takes as one
    # by merging at every size, so that a text with very many copies can be split
    texts = keyed.join(blocks.hint("merge"), (keyed["key"] == blocks["key"]) & keyed["doc_id"].eqNullSafe(blocks["first_id"])).select(blocks["key"], F.col("copies").alias("weight"), "text", "bytes")
    texts = stage(texts, "candidate-texts")
    # comparing takes more time than its bytes tell, so the number of tasks follows the work
    work = compared.join(blocks.select("key", "bytes"), "key").agg(F.sum("bytes")).first()[0] or 0
    dealt = compared.join(texts, "key").repartition(max(1, -(-work // TASK_BYTES)), "low_block", "high_block").sortWithinPartitions("low_block", "high_block", "key")
    found = stage(verified_links(dealt, n=n, threshold=threshold), "verified-links")

    final = components(found.where("key > root").select(F.col("key").alias("high"), F.col("root").alias("low")))
    roots = final.select(F.col("node").alias("key"), "root")
    links = found.groupBy("key").agg(F.sum("links").alias("links"))
    rooted = classes.join(links, "key", "left").join(roots, "key", "left").select("key", "first_id", "copies", F.coalesce("links", F.lit(0)).alias("links"), F.coalesce("root", "key").alias("root"))
    first = F.min_by("key", F.struct(F.col("first_id").isNull(), "first_id", "key"))
    least = stage(rooted.groupBy("root").agg(F.min("first_id").alias("class_id"), first.alias("class_key")), "class-names")
    answer = rooted.join(least, "root").select("key", "class_id", "class_key", (F.col("links") + F.col("copies") - 1).alias("links"))
    answer = stage(answer, "class-links")  # so that the rows of a text with very many copies can be split
    rows_of = keyed.select("key", "doc_id", wordless(F.col("text")).alias("wordless"))
    joined = rows_of.join(answer.hint("merge"), "key")
    return joined.select(
        "doc_id",
        F.when(F.col("wordless"), F.col("doc_id")).otherwise(F.col("class_id")).alias("class_id"),
        F.when(F.col("wordless"), 0).otherwise(F.col("links")).alias("links"),
        F.hex("key").alias("text_key"),
        F.hex(F.when(F.col("wordless"), F.col("key")).otherwise(F.col("class_key"))).alias("class_key"),
    )


def wordless(text: Column) -> Column:
    """No letter, digit or underscore, so no n-gram; true for a null text."""
    return ~F.coalesce(text, F.lit("")).rlike(r"[\p{L}\p{N}_]")


def op7_jaccard_join(spark, sf_dir: str) -> DataFrame:
    """Every document of ``documents`` with its class and number of links."""
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")).drop("class_key")


ORACLE = r"""
with recursive d as (select doc_id, coalesce(text, '') as text, regexp_extract_all(lower(coalesce(text, '')), '[\p{L}\p{N}_]+') as w from documents),
c as (select text, min(doc_id) as rep, count(*) as copies, any_value(w) as w from d group by text),
s as (select distinct rep, unnest(case when len(w) >= 5 then list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))
    when len(w) > 0 then [array_to_string(w, ' ')] else [] end) as g from c),
n as (select rep, count(*) as n from s group by rep),
p as (select a.rep as x, b.rep as y, count(*) as common from s a join s b on a.g = b.g and a.rep <> b.rep group by 1, 2),
l as (select x, y from p join n nx on nx.rep = x join n ny on ny.rep = y where common / (nx.n + ny.n - common) >= 0.8),
walk(x, y) as (select rep, rep from c union select walk.x, l.y from walk join l on l.x = walk.y),
root as (select x, min(y) as root from walk group by x),
degree as (select l.x, sum(c.copies) as k from l join c on c.rep = l.y group by l.x)
select d.doc_id, case when len(d.w) = 0 then d.doc_id else root end as class_id,
    (case when len(d.w) = 0 then 0 else copies - 1 + coalesce(k, 0) end)::bigint as links, upper(md5(d.text)) as text_key
from d join c using (text) join root on root.x = c.rep left join degree on degree.x = c.rep
"""
