"""Benchmark items inside documents: size-partitioned MinHash containment search, then exact containment of the item's shingles.

A one-permutation MinHash of a document keeps the smallest shingle hash of each bin, bins being equal ranges of hashes. An item's
shingle that the document holds is found if it is the smallest of its bin. For that to be likely whatever the document's size,
documents are partitioned by size, a partition's sketches having twice the bins of the one below; and items are classed by size,
as short items need fuller sketches. ``bins`` follows from the size of both and the wanted recall; sketches are as long as documents
at most, so the search costs time in proportion to the text.

An item of fewer words than a shingle is one shingle of all its words; documents are cut into runs of that many words, too, for the numbers of words that occur among
such items, so that a short item is found inside a long document.

Items are searched for in blocks of a stated size: a block's sketches are small, go to all executors, and every document is read
once for each block.
"""

from __future__ import annotations

import math
from collections import defaultdict

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_rows, runs, word_hashes

#: Items and characters of items that are searched for in one pass.
BLOCK_ITEMS = 20_000
BLOCK_CHARS = 32_000_000
SCHEMA = "n_item_shingles long, n_shared long, containment double"


def load(wanted: int, miss: float) -> float:
    """Shingles for each bin so that of ``wanted`` shared shingles one at least is smallest in its bin, but for ``miss``."""
    need = 1 - miss ** (1 / wanted)
    low, high = 1e-9, 64.0
    for _ in range(60):
        mid = (low + high) / 2
        low, high = (mid, high) if -math.expm1(-mid) / mid >= need else (low, mid)
    return low


class Items:
    """Sketches of a block of items for each size class and each number of bins."""

    def __init__(self, rows: list[tuple], threshold: float, recall: float, words: int):
        self.threshold = threshold
        self.ids, self.hashes = [], []
        self.classes: dict[tuple[int, int], list[int]] = defaultdict(list)  # by the words of a shingle, and by size
        for key, text in rows:
            if len(h := word_hashes(text)):
                width = min(words, len(h))
                found = runs(h, width)
                self.classes[width, len(found).bit_length()].append(len(self.ids))
                self.ids.append(key)
                self.hashes.append(found)
        self.widths = sorted({w for w, _ in self.classes})
        self.loads = {c: load(max(1, math.ceil(threshold * (1 << c - 1))), 1 - recall) for _, c in self.classes}
        self.sketches: dict[tuple[int, int, int], tuple[np.ndarray, np.ndarray]] = {}

    def bins(self, size: int, c: int) -> int:
        """log2 of the bins for documents of ``size`` shingles and items of class ``c``."""
        return max(0, math.ceil(math.log2((size + (1 << c)) / self.loads[c])))

    def sketch(self, width: int, c: int, bits: int) -> tuple[np.ndarray, np.ndarray]:
        if (width, c, bits) not in self.sketches:
            parts = [smallest(self.hashes[i], bits) for i in self.classes[width, c]]
            owner = np.repeat(self.classes[width, c], [len(p) for p in parts])
            every = np.concatenate(parts)
            order = np.argsort(every, kind="stable")
            self.sketches[width, c, bits] = every[order], owner[order]
        return self.sketches[width, c, bits]

    def search(self, text: str | None) -> list[tuple[int, int]]:
        """Items in ``text``, each with the shingles that both have."""
        words = word_hashes(text)
        docs = {w: d for w in self.widths if len(d := runs(words, w))}
        found = []
        for width, c in self.classes:
            if width not in docs:
                continue
            doc = docs[width]
            bits = self.bins(len(doc), c)
            own = smallest(doc, bits)
            hashes, owner = self.sketch(width, c, bits)
            low = np.searchsorted(hashes, own, "left")
            hit = (low < len(hashes)) & (hashes[np.minimum(low, len(hashes) - 1)] == own)
            if not hit.any():
                continue
            high = np.searchsorted(hashes, own[hit], "right")
            candidates = np.unique(np.concatenate([owner[a:b] for a, b in zip(low[hit], high, strict=True)]))
            for i in candidates.tolist():
                h = self.hashes[i]
                at = np.searchsorted(doc, h)
                shared = int((doc[np.minimum(at, len(doc) - 1)] == h).sum())
                if shared >= self.threshold * len(h):
                    found.append((i, shared))
        return found


def smallest(hashes: np.ndarray, bits: int) -> np.ndarray:
    """Of sorted hashes, the first of each of 2**bits equal ranges."""
    if bits == 0:
        return hashes[:1]
    if bits >= 64:
        return hashes
    part = hashes >> np.uint64(64 - bits)
    return hashes[np.concatenate([[True], part[1:] != part[:-1]])]


def find_items(docs: DataFrame, items: DataFrame, threshold: float = 0.8, words: int = 5, recall: float = 0.999999, key: str = "doc_id", text: str = "text", item_key: str = "item_id", item_text: str = "text") -> DataFrame:
    """A row for each document and item of which the document holds ``threshold`` of the shingles of ``words`` words at least.

    Null and blank texts hold nothing and are found nowhere. An item of fewer words than a shingle is found wherever its words follow each other. Repeated rows give repeated results; rows of an item that is given twice with one id are items of their own. Without items
    the result is empty. Extra columns are ignored.
    """
    sc = docs.sparkSession.sparkContext
    asked = items.select(items[item_key].alias("k"), items[item_text].alias("t"))
    n, chars = asked.agg(F.count("*"), F.coalesce(F.sum(F.length("t")), F.lit(0))).first()
    blocks = max(1, math.ceil(n / BLOCK_ITEMS), math.ceil(chars / BLOCK_CHARS))
    kind, item_kind = docs.schema[key].dataType.simpleString(), items.schema[item_key].dataType.simpleString()
    out = None
    for b in range(blocks):
        rows = asked if blocks == 1 else asked.where(F.pmod(F.xxhash64("k", "t"), F.lit(blocks)) == b)
        sent = sc.broadcast(Items([tuple(r) for r in rows.collect()], threshold, recall, words))  # bounded: one block of items

        def run(cols: dict[str, list], sent=sent) -> dict[str, list]:
            block = sent.value
            hits = [(k, i, s) for k, t in zip(cols["key"], cols["text"], strict=True) for i, s in block.search(t)]
            sizes = [len(block.hashes[i]) for _, i, _ in hits]
            return {"key": [h[0] for h in hits], "item": [block.ids[h[1]] for h in hits], "n_item_shingles": sizes, "n_shared": [h[2] for h in hits], "containment": [h[2] / s for h, s in zip(hits, sizes, strict=True)]}

        part = map_rows(docs.select(docs[key].alias("key"), docs[text].alias("text")), run, f"key {kind}, item {item_kind}, {SCHEMA}")
        out = part if out is None else out.unionAll(part)
    return out.withColumnsRenamed({"key": key, "item": item_key if item_key != key else f"item_{item_key}"})


def drop_contaminated(docs: DataFrame, items: DataFrame, key: str = "doc_id", **options) -> DataFrame:
    """The rows of ``docs`` that hold no item; extra columns stay. Rows with a null id always stay; of rows that repeat an id all go if one holds an item. Null and blank texts hold none."""
    hit = find_items(docs, items, key=key, **options).select(key).distinct()
    return docs.join(hit, key, "left_anti").select(docs.columns)


#: The same search by comparing all shingles.
ORACLE = """
WITH dw AS (SELECT doc_id, list_filter(regexp_split_to_array(lower(text), '\\s+'), lambda x: x <> '') AS w FROM documents),
iw AS (SELECT item_id, list_filter(regexp_split_to_array(lower(text), '\\s+'), lambda x: x <> '') AS w FROM benchmark),
k AS (SELECT DISTINCT least(5, len(w)) AS k FROM iw WHERE len(w) > 0),
ds AS (SELECT DISTINCT doc_id, unnest(list_transform(range(1, len(w) - k + 2), lambda i: array_to_string(w[i:i + k - 1], ' '))) AS g FROM dw, k WHERE len(w) >= k),
gs AS (SELECT DISTINCT item_id, unnest(list_transform(range(1, len(w) - least(5, len(w)) + 2), lambda i: array_to_string(w[i:i + least(5, len(w)) - 1], ' '))) AS g FROM iw WHERE len(w) > 0),
n AS (SELECT item_id, count(*) AS n_item_shingles FROM gs GROUP BY item_id)
SELECT doc_id, item_id, n_item_shingles, count(*) AS n_shared, CAST(count(*) AS DOUBLE) / n_item_shingles AS containment
FROM ds JOIN gs USING (g) JOIN n USING (item_id) GROUP BY doc_id, item_id, n_item_shingles HAVING count(*) >= 0.8 * n_item_shingles
"""
