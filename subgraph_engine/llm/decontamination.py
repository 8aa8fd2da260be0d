"""Benchmark decontamination by MinHash containment search, in DataFrame functions alone.

A text that contains at least a share c of an item's n shingles misses at most n - ceil(c * n) of them. So it has one of any
n - ceil(c * n) + 1 shingles of the item, in particular of those with the smallest hashes. These make the item's signature, whose length
depends on the item's size alone: items are partitioned by size, and the length of the document plays no part. The search over signatures
therefore finds every pair; exact containment of the shingles' words then decides.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Signature hashes that are broadcast at a time; a larger set of items is searched in blocks of that size.
BROADCAST_ROWS = 2_000_000
NOT_WORD = r"[^\p{L}\p{N}]+"


def plain_words(text: Column) -> Column:
    """Letters and digits in lower case; none for null."""
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), NOT_WORD), lambda w: w != "")


def shingles(words: Column, size: int, make) -> Column:
    """make(words of a shingle) for each shingle; the whole of a shorter text, nothing of an empty one."""
    n = F.size(words)
    each = F.transform(F.sequence(F.lit(0), n - size), lambda i: make([F.get(words, i + k) for k in range(size)]))
    short = F.array(make([F.array_join(words, " ")]))
    return F.when(n >= size, each).when(n > 0, short)


class Decontamination:
    """Pairs of a document and an item whose shingles it contains to at least `share`, in hundredths.

    Null and empty texts and items have no shingles and no pairs; shorter ones than a shingle are one shingle. Repeated items under one id
    count as one, with their shingles together; repeated rows of a document give one pair. Null ids form no pairs.
    """

    def __init__(self, size: int = 5, share: int = 80):
        self.size, self.share = size, share

    def _items(self, items: DataFrame, id: str, text: str) -> DataFrame:
        """(item, n, need, shingle, hash, place): distinct shingles of each item in the order of their hashes."""
        words = items.where(F.col(id).isNotNull()).select(F.col(id).alias("item"), plain_words(F.col(text)).alias("w"))
        each = words.select("item", F.explode(shingles(F.col("w"), self.size, lambda ws: F.concat_ws(" ", *ws))).alias("shingle")).distinct()
        lists = each.groupBy("item").agg(F.array_sort(F.collect_list(F.struct(F.xxhash64("shingle").alias("hash"), "shingle"))).alias("all"))
        n = F.size("all")
        return lists.select("item", n.alias("n"), F.ceil(n * self.share / 100).cast("int").alias("need"), F.posexplode("all").alias("place", "s")).select(
            "item", "n", "need", "place", "s.hash", "s.shingle"
        )

    def pairs(self, docs: DataFrame, items: DataFrame, id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text") -> DataFrame:
        """(doc id, item id, n_shingles, n_shared, containment)."""
        ordered = self._items(items, item_id, item_text)
        signature = ordered.where(F.col("place") <= F.col("n") - F.col("need"))
        blocks = max(1, -(-signature.count() // BROADCAST_ROWS))
        docs = docs.where(F.col(id).isNotNull()).select(F.col(id).alias("doc"), F.col(text).alias("t"))
        words = docs.select("doc", plain_words(F.col("t")).alias("w"))
        hashes = words.select("doc", F.explode(shingles(F.col("w"), self.size, lambda ws: F.xxhash64(F.concat_ws(" ", *ws)))).alias("hash"))
        found = None
        for b in range(blocks):
            block = signature.where(F.pmod(F.hash("item"), F.lit(blocks)) == b).groupBy("hash").agg(F.collect_set("item").alias("items"))
            hit = hashes.join(F.broadcast(block), "hash").select("doc", F.explode("items").alias("item"))
            found = hit if found is None else found.unionByName(hit)
        pairs = found.distinct()
        wanted = ordered.groupBy("item").agg(F.first("n").alias("n"), F.first("need").alias("need"), F.collect_list("shingle").alias("of_item"))
        texts = docs.join(pairs.select("doc").distinct(), "doc", "left_semi").select("doc", plain_words(F.col("t")).alias("w"))
        texts = texts.select("doc", F.array_distinct(shingles(F.col("w"), self.size, lambda ws: F.concat_ws(" ", *ws))).alias("of_doc"))
        shared = F.size(F.array_intersect("of_item", "of_doc"))
        out = pairs.join(wanted, "item").join(texts, "doc").select("doc", "item", "n", "need", shared.alias("n_shared"))
        out = out.where("n_shared >= need").groupBy("doc", "item").agg(F.max("n").alias("n"), F.max("n_shared").alias("n_shared"))
        return out.select(
            F.col("doc").alias(id), F.col("item").alias(item_id), F.col("n").cast("long").alias("n_shingles"), F.col("n_shared").cast("long").alias("n_shared"), (F.col("n_shared") / F.col("n")).alias("containment")
        )

    def clean(self, docs: DataFrame, items: DataFrame, id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text") -> DataFrame:
        """The rows of docs that contain no item, with the columns of docs."""
        leaks = self.pairs(docs, items, id, text, item_id, item_text).select(F.col(id).alias("_leak")).distinct()
        return docs.join(leaks, docs[id] == leaks["_leak"], "left_anti").select(*docs.columns)
