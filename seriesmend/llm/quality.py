"""Quality rules in Spark SQL: base counts, and Jensen-Shannon distance of a document's
character-class and common-word histograms to language references.

Common words are learned: per language, the words in most documents, counted over all
documents (lower case, one count a document).  A language's reference holds the median share of each
class and the mean share of each word over its documents that are long enough and pass the base
rules, so that junk moves it little; rows of unknown language make one reference when no other exists,
and a language needs `min_docs` such documents to serve, unless none has so many.  A document is compared with every reference and takes the smallest distance, so its
own language label is no input of its verdict.

Limits come from the data: a far fence of the distances (third quartile plus `spread` times
the distance of the quartiles) over all documents that are long enough and pass the base rules.
For words, a reference's limit is the distance of a text without any common word where that is
less; a text at the limit fails.  A reference with under `listed` of its words in the list has
no word limit.  Documents below `min_words` words or `min_chars` characters are too short for
their histograms and are judged by the base rules alone.  One pass over the texts counts
words, one makes a narrow table of counts (written to the shared folder); references, fences
and verdicts read that table.

Defined cases.  Null texts have no words (and fail the base rule).  Repeated rows give
repeated results; an empty table an empty result; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD_RE, stash

# Character classes (each a negated class, whose matches are cut out before counting).
CLASSES = {"upper": r"[^\p{Lu}]+", "digit": r"[^0-9]+", "space": r"[^\x20\x09-\x0D]+", "symbol": r"[^#*$%&|<>]+", "mark": r"[^.,;:!?'\"()\[\]/@_=+-]+"}
#: Runs of characters in no class; cut out once, so the classes are counted on what little remains.
NO_CLASS = r"[^\p{Lu}0-9\x20\x09-\x0D#*$%&|<>.,;:!?'\"()\[\]/@_=+-]+"
def common_words(docs: DataFrame, per_lang: int = 24, share: float = 0.02) -> list[str]:
    """The words of most documents of each language, in the order of their bytes.

    Counted over all documents with partial sums; only words of at least `share` of a
    language's documents are ranked, so what is ranked and collected is bounded by the number
    of languages."""
    d = docs.select(F.coalesce(F.col("lang").cast("string"), F.lit("")).alias("lang"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    n = d.groupBy("lang").agg(F.count("*").alias("n"))
    words = d.select("lang", F.explode(F.expr(f"array_distinct(regexp_extract_all(lower(text), r'{WORD_RE}', 0))")).alias("word")).groupBy("lang", "word").agg(F.count("*").alias("c"))
    often = words.join(F.broadcast(n), "lang").where(F.col("c") >= share * F.col("n"))  # n: a row per language
    nth = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("c"), "word"))
    rows = often.withColumn("nth", nth).where(F.col("nth") <= per_lang).select("lang", "word").collect()  # per_lang rows a language
    named = {r["word"] for r in rows if r["lang"]} or {r["word"] for r in rows}
    return sorted(named, key=str.encode)


def _quoted(words: list[str]) -> str:
    return ", ".join("'" + w.replace("\\", "\\\\").replace("'", "\\'") + "'" for w in words)


def counts(docs: DataFrame, common: list[str]) -> DataFrame:
    """The narrow table: base counts and histograms of every row of docs."""
    d = docs.select("doc_id", F.col("lang").cast("string").alias("lang"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    d = d.withColumn("words", F.expr(f"regexp_extract_all(text, r'{WORD_RE}', 0)")).withColumn("n", F.size("words"))
    keys = "transform(sequence(0, n - 3), i -> xxhash64(words[i], words[i + 1], words[i + 2]))"
    d = d.withColumn("keys", F.expr(f"CASE WHEN n >= 3 THEN {keys} ELSE CAST(array() AS array<bigint>) END"))
    # Only documents with a repeated window sort their windows.
    tagged = "sort_array(transform(keys, (h, i) -> named_struct('h', h, 'i', i)))"
    d = d.withColumn("tagged", F.expr(f"CASE WHEN size(array_distinct(keys)) < size(keys) THEN {tagged} ELSE CAST(array() AS array<struct<h: bigint, i: int>>) END"))
    m = "size(tagged)"
    twice = f"filter(tagged, (t, j) -> (j > 0 AND tagged[j - 1].h = t.h) OR (j < {m} - 1 AND get(tagged, j + 1).h = t.h))"
    d = d.withColumn("at", F.expr(f"sort_array(transform({twice}, t -> t.i))"))
    d = d.withColumn("n_repeat_words", F.expr("CAST(aggregate(at, named_struct('end', 0, 'sum', 0), (acc, i) -> named_struct('end', i + 3, 'sum', acc.sum + i + 3 - greatest(acc.end, i)), acc -> acc.sum) AS BIGINT)"))
    d = d.withColumn("lines", F.expr("CASE WHEN contains(text, '\\n') THEN filter(split(text, '\\n', -1), x -> x RLIKE r'[^\\x20\\x09-\\x0D]') ELSE CAST(array() AS array<string>) END"))
    chars = F.length("text")
    d = d.withColumn("cut", F.regexp_replace("text", F.lit(NO_CLASS), F.lit("")))
    for name, pattern in CLASSES.items():
        d = d.withColumn(f"c_{name}", F.length(F.regexp_replace("cut", F.lit(pattern), F.lit(""))))
    d = d.withColumn("chars", chars)
    # Every listed word joins the sorted words once, so its count is the gap to the next one less one.
    listed = f"CAST(array({_quoted(common)}) AS array<string>)"
    inside = f"w IN ({_quoted(common)})" if common else "false"
    d = d.withColumn("common", F.expr(f"filter(transform(words, w -> lower(w)), w -> {inside})"))
    d = d.withColumn("ranked", F.expr(f"sort_array(concat(common, {listed}))"))
    d = d.withColumn("first_at", F.expr(f"transform({listed}, w -> array_position(ranked, w))"))
    gap = "(p, i) -> CAST(coalesce(get(first_at, i + 1), size(ranked) + 1) - p - 1 AS INT)"
    d = d.withColumn("word_hist", F.expr(f"CASE WHEN size(common) = 0 THEN array_repeat(0, {len(common)}) ELSE transform(first_at, {gap}) END"))
    rest = F.col("chars") - sum((F.col(f"c_{c}") for c in CLASSES), F.lit(0))
    return d.select(
        "doc_id", "lang", F.col("n").cast("long").alias("n_words"), (F.col("chars") - F.col("c_space")).cast("long").alias("word_chars"), F.col("c_symbol").cast("long").alias("n_symbols"),
        F.expr("CAST(size(lines) - size(array_distinct(lines)) AS BIGINT)").alias("n_dup_lines"), "n_repeat_words",
        F.array(*[F.col(f"c_{c}").cast("long") for c in CLASSES], F.greatest(rest, F.lit(0)).cast("long")).alias("char_hist"),
        F.concat(F.col("word_hist"), F.array(F.col("n") - F.size("common"))).cast("array<bigint>").alias("word_hist"),
    )


def share_sql(counts_: str) -> str:
    """An array of counts as parts of its total; null when all are zero."""
    total = f"aggregate({counts_}, CAST(0 AS DOUBLE), (s, x) -> s + x)"
    # The total rides in a one-element array, so it is summed once a row.
    return f"transform(array({total}), t -> CASE WHEN t > 0 THEN transform({counts_}, x -> x / t) END)[0]"


def distance_sql(p: str, q: str) -> str:
    """Jensen-Shannon distance (base 2) of two arrays of shares; 1 when either is null."""
    term = "(a, b) -> (CASE WHEN a > 0 THEN a * log2(2 * a / (a + b)) ELSE 0D END) + (CASE WHEN b > 0 THEN b * log2(2 * b / (a + b)) ELSE 0D END)"
    return f"coalesce(sqrt(greatest(0D, aggregate(zip_with({p}, {q}, {term}), CAST(0 AS DOUBLE), (s, x) -> s + x) / 2)), 1D)"


def js_sql(p: str, q: str) -> str:
    """Jensen-Shannon distance (base 2) of two arrays of counts; 1 when either is all zero."""
    return distance_sql(share_sql(p), share_sql(q))


def references(shares: DataFrame, words: int) -> DataFrame:
    """lang, n and the reference histograms, from the shares of all rows (one shuffle row per
    task and language).  Words stand with their mean share, as most have the median 0."""
    mid = lambda c, i: F.percentile_approx(F.col(c)[i], 0.5, 1000)
    char = F.array(*[mid("char_share", i) for i in range(len(CLASSES) + 1)]).alias("char_hist")
    word = F.array(*[F.avg(F.col("word_share")[i]) for i in range(words + 1)]).alias("word_hist")
    return shares.groupBy("lang").agg(F.count("*").alias("n"), char, word)


def quality(docs: DataFrame, min_words: int = 50, min_chars: int = 200, min_docs: int = 10, spread: float = 16.0, listed: float = 0.05, per_lang: int = 24) -> DataFrame:
    """doc_id, n_words, the four base counts, base_failed, char_js, word_js, char_far, word_far, kept."""
    words = common_words(docs, per_lang)
    narrow = stash(counts(docs, words), "quality")
    base_failed = F.expr("n_words < 50 OR 100 * n_repeat_words > 50 * n_words")
    long_enough = (F.col("n_words") >= min_words) & (F.col("word_chars") >= min_chars)
    d = narrow.withColumns({f"{name}_share": F.expr(share_sql(f"{name}_hist")) for name in ("char", "word")})
    refs = references(d.where(long_enough & ~base_failed), len(words)).orderBy(F.desc("n"), "lang").collect()  # a row per language
    refs = [r for r in refs if r["lang"] is not None] or refs
    refs = [r for r in refs if r["n"] >= min_docs] or refs
    lit = lambda r: "array(" + ", ".join(f"{float(x) / sum(r)!r}D" for x in r) + ")" if sum(r) > 0 else "CAST(NULL AS array<double>)"
    least = lambda each: "least(" + ", ".join(each) + ")" if len(each) > 1 else each[0] if each else "1D"
    for name in ("char", "word"):
        d = d.withColumn(f"{name}_js", F.expr(least([distance_sql(f"{name}_share", lit(r[f"{name}_hist"])) for r in refs])))
    quartiles = [F.percentile_approx(f"{name}_js", F.array(F.lit(0.25), F.lit(0.75)), 1000).alias(name) for name in ("char", "word")]
    q = d.where(long_enough & ~base_failed).agg(*quartiles).first()
    fence = {name: q[name][1] + spread * (q[name][1] - q[name][0]) if q[name] else 1.0 for name in ("char", "word")}
    # A text without common words, against each reference that knows enough of its language's words.
    none = f"array_append(array_repeat(0D, {len(words)}), 1D)"
    told = [r for r in refs if sum(r["word_hist"][:-1]) >= listed * sum(r["word_hist"]) > 0]
    tests = [f"({distance_sql('word_share', lit(r['word_hist']))} >= least({fence['word']!r}D, {distance_sql(none, lit(r['word_hist']))} - 1e-9D))" for r in told]
    d = d.withColumn("char_far", long_enough & (F.col("char_js") > fence["char"]))
    d = d.withColumn("word_far", long_enough & F.expr(" AND ".join(tests) if refs and len(tests) == len(refs) else "false"))
    kept = ~base_failed & ~F.col("char_far") & ~F.col("word_far")
    return d.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", base_failed.alias("base_failed"), F.round("char_js", 6).alias("char_js"), F.round("word_js", 6).alias("word_js"), "char_far", "word_far", kept.alias("kept"))
