"""Benchmark decontamination in DataFrame functions only: test n-grams against training token windows.

Test windows of a proven size travel to every task as hash sets; each token
window whose words may begin, halve and end a test window is looked up in place.
Beyond that size the windows of every distinct text are joined with the test
windows, by text digest, so no row numbers are needed and results are the same.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WINDOW = 10
#: Bytes of test windows up to which they travel as hash sets inside the plan; beyond it, windows are joined.
SET_BYTES = 16 << 20

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_BREAKS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
_RAW_BREAKS = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"  # of text that still has capitals
_RAW_WORDS = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"


def words_of(text: Column) -> Column:
    """Lower-cased (A-Z only) words; null text has none."""
    return F.array_remove(F.split(F.translate(F.coalesce(text, F.lit("")), _UPPER, _LOWER), _BREAKS), "")


def windows_at(words: Column, length: int) -> Column:
    """Windows of ``length`` consecutive words, joined by a space, in order; none if there are fewer words."""
    n = F.size(words)
    starts = F.when(n >= length, F.sequence(F.lit(1), n - length + 1)).otherwise(F.array().cast("array<int>"))
    return F.transform(starts, lambda i: F.array_join(F.slice(words, i, length), " "))


def benchmark_windows(items: DataFrame, length: int = WINDOW) -> DataFrame:
    """Distinct (item_id, len, w). An item of fewer words, but not none, is one window; null texts have none. Items with a null id count as one item."""
    own = items.select("item_id", words_of(F.col("text")).alias("words"))
    own = own.select("item_id", "words", F.size("words").alias("n")).where("n > 0")
    w = F.when(F.col("n") >= length, windows_at(F.col("words"), length)).otherwise(F.array(F.array_join("words", " ")))
    return own.select("item_id", F.least(F.col("n"), F.lit(length)).alias("len"), F.explode(w).alias("w")).distinct()


class TestWindows:
    """The test windows, held as sets when their size is proven small; ``small`` tells which.

    Their total size is summed by a query before anything is collected.
    """

    __test__ = False

    def __init__(self, items: DataFrame, length: int = WINDOW, set_bytes: int = SET_BYTES):
        self.length = length
        self.table = benchmark_windows(items, length)
        total, *_ = self.table.agg(F.coalesce(F.sum(F.octet_length("w") + 24), F.lit(0))).head()
        self.small = total <= set_bytes
        rows = self.table.select("len", "w").distinct().collect() if self.small else []
        self.sets: dict[int, list[str]] = {}
        for r in sorted(rows):
            self.sets.setdefault(r["len"], []).append(r["w"])
        self.lengths = sorted(self.sets) if self.small else [r["len"] for r in self.table.select("len").distinct().collect()]


def _set_sql(name: str, values) -> str:
    return f"{name} in ({', '.join(repr_sql(v) for v in values)})" if values else "false"


def repr_sql(word: str) -> str:
    if "'" in word or "\\" in word:
        raise ValueError("words hold no quotes or backslashes")
    return f"'{word}'"


def hit_windows(words: str, tests: TestWindows) -> Column:
    """Array of (pos, len, w) of the windows that are in the test set, for an array column of words.

    A window is built only where its first, middle and last words occur at
    those places in test windows; then the whole window is looked up.
    """
    found = []
    for length in tests.lengths:
        own = tests.sets[length]
        split = [w.split(" ") for w in own]
        checks = " and ".join(_set_sql(f"element_at({words}, i + {k})", sorted({s[k] for s in split})) for k in sorted({0, length - 1, length // 2}))
        window = f"array_join(slice({words}, i, {length}), ' ')"
        starts = f"case when size({words}) >= {length} then sequence(1, size({words}) - {length - 1}) else cast(array() as array<int>) end"
        found.append(f"transform(filter({starts}, i -> {checks} and {_set_sql(window, own)}), i -> named_struct('pos', i, 'len', {length}, 'w', {window}))")
    if not found:
        return F.expr("cast(array() as array<struct<pos:int,len:int,w:string>>)")
    return F.expr(f"concat({', '.join(found)})")


def hit_words(hits: Column) -> Column:
    """Distinct word positions inside any hit window."""
    return F.array_distinct(F.flatten(F.transform(hits, lambda h: F.sequence(h["pos"], h["pos"] + h["len"] - 1))))


_NONE = "cast(array() as array<struct<pos:int,len:int,w:string>>)"


def _own_name(what: str) -> str:
    """A column name that no table has."""
    return f"{what}_{uuid.uuid4().hex}"


def _with_hits(docs: DataFrame, tests: TestWindows, words: str, hits: str) -> DataFrame:
    """Every row with the columns ``words`` and ``hits``, its hit windows."""
    if tests.small:
        return docs.withColumn(words, words_of(docs["text"])).withColumn(hits, hit_windows(words, tests))
    mark, same = _own_name("mark"), _own_name("same")

    def placed(n: int) -> Column:
        return F.transform(windows_at(F.col("words"), n), lambda w, i: F.struct((i + 1).alias("pos"), F.lit(n).alias("len"), w.alias("w")))

    digest = F.sha2(F.encode("text", "UTF-8"), 256)
    texts = docs.where("text is not null").select(digest.alias("mark"), "text").dropDuplicates(["mark"]).select("mark", words_of(F.col("text")).alias("words"))
    each = texts.select("mark", F.explode(F.concat(*[placed(n) for n in tests.lengths])).alias("h")).select("mark", "h.*")
    met = each.join(tests.table.select("w", "len").distinct(), ["w", "len"], "left_semi")
    found = met.groupBy(F.col("mark").alias(same)).agg(F.sort_array(F.collect_list(F.struct("pos", "len", "w"))).alias(hits))
    marked = docs.withColumn(mark, digest)
    return marked.join(found, marked[mark] == found[same], "left").withColumn(hits, F.coalesce(hits, F.expr(_NONE))).withColumn(words, words_of(F.col("text"))).drop(mark, same)


def contamination(docs: DataFrame, items: DataFrame, length: int = WINDOW, set_bytes: int = SET_BYTES) -> DataFrame:
    """Words, hit words and hitting items of every row.

    Each row is judged for itself, so rows that repeat an id give one result
    each. Null text has no words; an empty benchmark hits nothing; an empty
    table gives an empty result; items without an id count as one, which
    items_sha256 leaves out. Only hit windows meet the item table, which is
    broadcast if the size check passed.
    """
    tests = TestWindows(items, length, set_bytes)
    owners = tests.table.select("w", "item_id", F.lit(True).alias("owned"))
    if tests.small:
        owners = F.broadcast(owners)
    scanned = _with_hits(docs.select("doc_id", "text"), tests, "words", "hits").withColumn("nth", F.monotonically_increasing_id())
    each = scanned.select(
        "nth", "doc_id", F.size("words").alias("n_words"), F.size(hit_words(F.col("hits"))).alias("n_hit"), F.explode_outer(F.array_distinct(F.transform("hits", lambda h: h["w"]))).alias("w")
    )
    rows = each.join(owners, "w", "left").groupBy("nth", "doc_id", "n_words", "n_hit").agg(F.collect_set(F.when(F.col("owned"), F.struct(F.col("item_id").cast("string").alias("i")))).alias("items"))
    names = F.array_join(F.array_sort(F.transform("items", lambda x: x["i"])), ",")  # leaves nulls out
    return rows.select(
        "doc_id", F.col("n_words").cast("long").alias("n_words"), F.col("n_hit").cast("long").alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.encode(names, "UTF-8"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"),
    )


def remove_documents(docs: DataFrame, items: DataFrame, length: int = WINDOW, set_bytes: int = SET_BYTES) -> DataFrame:
    """The rows without a hit, all columns kept; judged row by row, nothing is shuffled while the test set is small."""
    words, hits, nth = _own_name("words"), _own_name("hits"), _own_name("nth")
    # the row number keeps the optimiser from moving the filter below the word list, which would split the text for every word
    found = _with_hits(docs, TestWindows(items, length, set_bytes), words, hits).withColumn(nth, F.monotonically_increasing_id())
    return found.where((F.size(hits) == 0) & (F.col(nth) >= 0)).select(*docs.columns)


def remove_spans(docs: DataFrame, items: DataFrame, length: int = WINDOW, set_bytes: int = SET_BYTES) -> DataFrame:
    """Every row, hit words cut from ``text`` together with the separators before them inside a span."""
    words, hits, hit, seps, plain, new = (_own_name(x) for x in ("words", "hits", "hit", "seps", "plain", "new"))
    found = _with_hits(docs, TestWindows(items, length, set_bytes), words, hits).withColumn(hit, hit_words(F.col(hits)))
    text = F.coalesce(F.col("text"), F.lit(""))
    cut = found.withColumn(seps, F.split(text, _RAW_WORDS)).withColumn(plain, F.array_remove(F.split(text, _RAW_BREAKS), ""))
    pieces = F.expr(f"transform({plain}, (w, i) -> case when array_contains({hit}, i + 1) then case when array_contains({hit}, i) then '' else {seps}[i] end else concat({seps}[i], w) end)")
    whole = F.concat(F.array_join(pieces, ""), F.coalesce(F.expr(f"{seps}[size({plain})]"), F.lit("")))
    cut = cut.withColumn(new, F.when(F.size(hit) == 0, F.col("text")).otherwise(whole))
    return cut.select(*[F.col(new).alias("text") if c == "text" else F.col(f"`{c}`") for c in docs.columns])


ORACLE_SQL = r"""
with d as (select doc_id, row_number() over () as nth, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[0-9a-z\x{80}-\x{10FFFF}]+') as ws from documents),
i as (select item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[0-9a-z\x{80}-\x{10FFFF}]+') as ws from benchmark),
iw as (select distinct item_id, least(len(ws), 10) as n, array_to_string(ws[k : k + least(len(ws), 10) - 1], ' ') as w
       from (select item_id, ws, unnest(range(1, greatest(len(ws) - 10, 0) + 2)) as k from i where len(ws) > 0)),
ns as (select distinct n from iw),
dw as (select nth, n, k, array_to_string(ws[k : k + n - 1], ' ') as w
       from (select nth, ws, n, unnest(range(1, len(ws) - n + 2)) as k from d, ns where len(ws) >= n)),
hits as (select dw.nth, dw.n, dw.k, iw.item_id from dw join iw on dw.w = iw.w and dw.n = iw.n),
covered as (select nth, count(distinct p) as n_hit from (select distinct nth, unnest(range(k, k + n)) as p from hits) group by nth),
owners as (select nth, count(*) as n_items, string_agg(item, ',' order by item) as items from (select distinct nth, cast(item_id as varchar) as item from hits) group by nth)
select d.doc_id, cast(len(d.ws) as bigint) as n_words, cast(coalesce(c.n_hit, 0) as bigint) as n_hit, cast(coalesce(o.n_items, 0) as bigint) as n_items,
       sha256(coalesce(o.items, '')) as items_sha256, coalesce(c.n_hit, 0) > 0 as contaminated
from d left join covered c using (nth) left join owners o using (nth)
"""
