"""Quality rules on native expressions only: base measures of a text, then line frequency across the documents of a host.

Lines are normalised (blanks joined and trimmed, A-Z lower, digits as 0) and hashed. For each host the documents that hold a line are
counted, each once. A line in more documents than `LINE_DOCS` and than `LINE_SHARE` of the host's documents is boilerplate and is removed; a document that loses more
than `DEPLETED` of its characters is rejected.

Words never leave their row: repeated windows are found by sorting hashes inside the row, and only lines are shuffled, counted before the
exchange. Frequent lines meet the documents through a filter of checked size, then an exact join that can split a hot line.

Defined results: null text has no words, and fails the base rules; a null host is a host of its own; repeated rows count as documents each and
get the same verdict; lines without a word are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from twosite.llm.common import cut, let, table
from twosite.llm.thinning import thin

#: A removed line is in more documents of its host than this,
LINE_DOCS = 20
#: and in more than this share of them.
LINE_SHARE = 0.005
#: Share of characters lost beyond which a document is depleted.
DEPLETED = 0.5
#: Fixed values of the contract.
WINDOW, LEAST_WORDS, MOST_REPEATED = 8, 20, 30

_BLANKS = " \t\n\x0b\f\r"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def words_of(text: Column) -> Column:
    bare = F.btrim(text, F.lit(_BLANKS))
    return F.when(bare != "", F.split(bare, r"[ \t-\r]+")).otherwise(F.array().cast("array<string>"))


def without(text: Column, chars: str) -> Column:
    """`text` less some characters: one search for each, which ends at once for those that a text does not have."""
    for c in chars:
        text = F.replace(text, F.lit(c), F.lit(""))
    return text


def chars_of(text: Column) -> Column:
    """Code points in words."""
    return F.length(without(text, _BLANKS)).cast("long")


def repeated_words(words: Column, window: int = WINDOW) -> Column:
    """Words inside windows that occur twice or more; the first occurrence counts."""

    def starts_to_words(starts):
        gaps = F.transform(F.sequence(F.lit(0), F.size(starts) - 1), lambda j: F.coalesce(F.least(F.lit(window), F.get(starts, j + 1) - F.get(starts, j)), F.lit(window)))
        return F.aggregate(gaps, F.lit(0).cast("long"), lambda a, x: a + x)

    def sorted_to_words(s):
        same = lambda i, j: F.get(s, i)["h"] == F.get(s, j)["h"]
        twice = F.filter(F.sequence(F.lit(0), F.size(s) - 1), lambda j: F.coalesce(same(j, j - 1), F.lit(False)) | F.coalesce(same(j, j + 1), F.lit(False)))
        return let(F.array_sort(F.transform(twice, lambda j: F.get(s, j)["i"])), starts_to_words)

    def hashes_to_words(h):
        pairs = F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i")))
        return F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0).cast("long")).otherwise(let(F.array_sort(pairs), sorted_to_words))

    def words_to_words(w):
        hashes = F.transform(F.sequence(F.lit(0), F.size(w) - window), lambda i: F.xxhash64(*[F.get(w, i + k) for k in range(window)]))
        return F.when(F.size(w) <= window, F.lit(0).cast("long")).otherwise(let(hashes, hashes_to_words))

    return let(words, words_to_words)


def normal_lines(text: Column) -> Column:
    """Lines of a text in normal form. The text is folded as a whole, its lines are only cut and trimmed."""
    folded = F.translate(F.regexp_replace(text, r"[ \t\x0b\f\r]+", " "), _UPPER + "123456789", _LOWER + "000000000")
    return F.split(folded, "\n")


def duplicate_lines(text: Column) -> Column:
    lines = F.filter(F.split(text, "\n"), lambda x: F.btrim(x, F.lit(_BLANKS)) != "")
    return let(lines, lambda x: (F.size(x) - F.size(F.array_distinct(x))).cast("long"))


def base_measures(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source") -> DataFrame:
    """id, host, k (row key) and the base measures."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.col(id_col).alias("id"), F.col(host_col).cast("string").alias("host"), text.alias("text"), F.xxhash64(F.lit(1), text, F.lit(2), F.col(id_col), F.lit(3), F.col(host_col)).alias("k"))
    both = let(words_of(F.col("text")), lambda w: F.struct(F.size(w).cast("long").alias("n"), repeated_words(w).alias("r")))
    rows = rows.select("id", "host", "k", both.alias("w"), chars_of(F.col("text")).alias("word_chars"), (F.length("text") - F.length(without(F.col("text"), "#*$%&|<>"))).cast("long").alias("n_symbols"), duplicate_lines(F.col("text")).alias("n_dup_lines"))
    return rows.select("id", "host", "k", F.col("w.n").alias("n_words"), "word_chars", "n_symbols", "n_dup_lines", F.col("w.r").alias("n_repeat_words"))


def keyed_lines(text: Column, host: Column) -> Column:
    """Of each line: key (hash of the normal line and the host) and code points in words; null keys for lines without a word."""

    def one(line):
        bare = F.btrim(line, F.lit(" "))
        return F.when(bare != "", F.struct(F.xxhash64(bare, F.lit(1), host).alias("k"), F.length(without(bare, " ")).cast("long").alias("chars")))

    return F.transform(normal_lines(text), one)


def lines_of(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source") -> DataFrame:
    """One row per line with a word: doc (row key), pos, k (line key), chars."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.xxhash64(F.lit(1), text, F.lit(2), F.col(id_col), F.lit(3), F.col(host_col)).alias("doc"), F.posexplode(keyed_lines(text, F.col(host_col).cast("string"))).alias("pos", "x"))
    return rows.where("x is not null").select("doc", "pos", "x.k", "x.chars")


def frequent_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source", line_docs: int = LINE_DOCS, line_share: float = LINE_SHARE) -> DataFrame:
    """Keys of the lines above the limits."""
    host = F.col(host_col).cast("string")
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    held = docs.select(host.alias("host"), F.explode(F.array_distinct(F.transform(keyed_lines(text, host), lambda x: x["k"]))).alias("k")).where("k is not null")
    counts = held.groupBy("k").agg(F.count("*").alias("n"), F.min("host").alias("host")).where(F.col("n") > line_docs)
    hosts = docs.groupBy(host.alias("of")).agg((F.count("*") * line_share).alias("least"))
    return counts.join(hosts, F.col("host").eqNullSafe(F.col("of"))).where("n > least").select("k")


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source", line_docs: int = LINE_DOCS, line_share: float = LINE_SHARE, depleted: float = DEPLETED) -> DataFrame:
    """One row per document: id, base measures, base_failed, kept, removed_chars."""
    frequent = cut(frequent_lines(docs, id_col, text_col, host_col, line_docs, line_share))
    hits = thin(lines_of(docs, id_col, text_col, host_col), frequent).join(frequent, "k", "left_semi")
    # Repeated rows share a key; each of their lines counts once.
    removed = hits.groupBy("doc", "pos").agg(F.max("chars").alias("chars")).groupBy("doc").agg(F.sum("chars").alias("removed"))
    rows = base_measures(docs, id_col, text_col, host_col).join(removed, F.col("k") == F.col("doc"), "left")
    failed = (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > MOST_REPEATED * F.col("n_words"))
    gone = F.coalesce("removed", F.lit(0).cast("long"))
    return rows.select(
        F.col("id").alias(id_col), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        failed.alias("base_failed"), (~failed & (gone <= depleted * F.col("word_chars"))).alias("kept"), gone.alias("removed_chars"),
    )


def remove_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source") -> DataFrame:
    """id, text without its frequent lines: for those who want the cleaned text, not only the verdict."""
    frequent = cut(frequent_lines(docs, id_col, text_col, host_col))
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    hits = thin(lines_of(docs, id_col, text_col, host_col), frequent).join(frequent, "k", "left_semi").groupBy("doc").agg(F.collect_set("pos").alias("gone"))
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.xxhash64(F.lit(1), text, F.lit(2), F.col(id_col), F.lit(3), F.col(host_col)).alias("k")).join(hits, F.col("k") == F.col("doc"), "left")
    kept = F.array_join(F.filter(F.split("text", "\n"), lambda x, i: ~F.array_contains("gone", i)), "\n")
    return rows.select(F.col("id").alias(id_col), F.when(F.col("gone").isNull(), F.col("text")).otherwise(kept).alias(text_col))


def op3_line_frequency(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base measures and verdict for every document, with its source as host."""
    return judge(table(spark, sf_dir, "documents")).drop("removed_chars")


_W = "list_filter(string_split_regex(text, '[ \\t-\\r]+'), lambda x: x <> '')"
_LINE = "translate(regexp_replace(trim(line, e' \\t\\n\\x0b\\f\\r'), '[ \\t-\\r]+', ' ', 'g'), '{}', '{}')".format(_UPPER + "123456789", _LOWER + "000000000")
ORACLE = f"""
with d as (
  select row_number() over () as r, doc_id, source, coalesce(text, '') as text from documents
), w as (
  select r, unnest(list_zip(w, generate_series(1, len(w)))) as x from (select r, {_W} as w from d)
), words as (
  select r, x[1] as word, x[2] as i from w
), runs as (
  select r, i, word || chr(1) || lead(word, 1) over o || chr(1) || lead(word, 2) over o || chr(1) || lead(word, 3) over o || chr(1) || lead(word, 4) over o
    || chr(1) || lead(word, 5) over o || chr(1) || lead(word, 6) over o || chr(1) || lead(word, 7) over o as win
  from words window o as (partition by r order by i)
), twice as (
  select r, i from (select r, i, win, count(*) over (partition by r, win) as c from runs where win is not null) where c > 1
), rep as (
  select r, count(distinct i + k) as n from twice, (select unnest(generate_series(0, 7)) as k) group by r
), ln as (
  select r, source, {_LINE} as line, length(regexp_replace(line, '[ \\t-\\r]', '', 'g')) as chars, line as raw
  from (select r, source, unnest(string_split(text, chr(10))) as line from d)
), lw as (
  select * from ln where chars > 0
), freq as (
  select source, line from (select source, line, count(distinct r) as n from lw group by all) a
  where n > {LINE_DOCS} and n > {LINE_SHARE} * (select count(*) from d where d.source is not distinct from a.source)
), gone as (
  select r, sum(chars) as n from lw join freq on lw.line = freq.line and lw.source is not distinct from freq.source group by r
), dup as (
  select r, count(*) - count(distinct raw) as n from lw group by r
), m as (
  select doc_id, len({_W}) as n_words, length(regexp_replace(text, '[ \\t-\\r]', '', 'g')) as word_chars,
    length(regexp_replace(text, '[^#*$%&|<>]', '', 'g')) as n_symbols, coalesce(dup.n, 0) as n_dup_lines, coalesce(rep.n, 0) as n_repeat_words, coalesce(gone.n, 0) as removed
  from d left join rep using (r) left join gone using (r) left join dup using (r)
)
select doc_id, cast(n_words as bigint) as n_words, cast(word_chars as bigint) as word_chars, cast(n_symbols as bigint) as n_symbols, cast(n_dup_lines as bigint) as n_dup_lines,
  cast(n_repeat_words as bigint) as n_repeat_words, n_words < {LEAST_WORDS} or 100 * n_repeat_words > {MOST_REPEATED} * n_words as base_failed,
  not (n_words < {LEAST_WORDS} or 100 * n_repeat_words > {MOST_REPEATED} * n_words) and removed <= {DEPLETED} * word_chars as kept
from m
"""
