"""Quality rules, line first, in DataFrame expressions alone.

Every line is judged on its own, by rules of punctuation, navigation and boilerplate; lines that fail are removed, and a
document that loses too much of its text is rejected. Beside that stand counts over the whole text with two
fixed limits (base). All work on a document is one expression over its row: there is no shuffle.

A line fails when it
- repeats an earlier line of the document,
- is navigation: most of its words stand between bars or other dividers,
- is strewn with symbols, several of them for each two words,
- shouts: a third of its words end in two exclamation marks or more,
- is boilerplate: a short line with a set phrase of site furniture or licences,
- has no sentence: more than `line_words` words without any sentence punctuation.

Cases: a null text has no words, and fails base; null values elsewhere aren't read; a text of any length is judged whole; an
empty table gives an empty result; rows that repeat a doc_id are judged each.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .text import SEPARATORS, WORD, let

#: Fixed values of the contract.
SYMBOLS = "#*$%&|<>"
LEAST_WORDS, MOST_REPEATED = 50, 50

#: Fixed values of the line rules.
DIVIDERS = r"(?:^|\s)[|»«•·>/-](?=\s|$)"
PHRASES = (
    "all rights reserved", "licensed under", "released under the", "terms of use", "terms of service", "privacy policy", "cookie",
    "javascript", "subscribe", "sign up", "log in", "newsletter", "click here", "skip to content", "powered by", "copyright",
)
SHOUT = r"!{2,}(?=\s|$)"
SENTENCE = r"[.!?;:,…。！？।؟]"


def repeated_words(words: Column) -> Column:
    """Words in windows of three words that the array holds twice or more.

    Hashes of windows and their places are packed into longs, so one primitive sort brings equal windows together.
    """

    def from_grams(grams: Column, bits: Column) -> Column:
        keep = lambda g: F.call_function("shiftleft", F.call_function("shiftright", g, bits), bits)
        packed = F.sort_array(F.transform(grams, lambda g, i: keep(g).bitwiseOR(i.cast("long"))))
        mask = F.call_function("shiftleft", F.lit(1).cast("long"), bits) - 1
        place = lambda x: x.bitwiseAND(mask).cast("int")

        def marks(ordered: Column) -> Column:
            alike = lambda x, y: (F.call_function("shiftright", x.bitwiseXOR(y), bits) == 0) & (F.get(grams, place(x)) == F.get(grams, place(y)))
            n = F.size(ordered)
            hit = lambda x, k: ((k > 0) & alike(x, F.get(ordered, k - 1))) | ((k < n - 1) & alike(x, F.get(ordered, k + 1)))
            return F.sort_array(F.transform(F.filter(ordered, hit), place))

        # a window adds its three words, less what the next one starts within
        total = lambda at: F.aggregate(F.transform(at, lambda p, k: F.least(F.lit(3), F.coalesce(F.get(at, k + 1) - p, F.lit(3)))), F.lit(0).cast("long"), lambda a, x: a + x)
        return let(packed, lambda o: let(marks(o), total))

    grams = F.transform(F.slice(words, 1, F.greatest(F.size(words) - 2, F.lit(0))), lambda w, i: F.xxhash64(w, F.get(words, i + 1), F.get(words, i + 2)))
    bits = F.length(F.bin(F.size(words).cast("long")))
    return F.when(F.size(words) < 3, F.lit(0).cast("long")).otherwise(let(grams, lambda g: let(bits, lambda b: from_grams(g, b))))


def count_chars(text: Column, chars: str) -> Column:
    return (F.char_length(text) - F.char_length(F.translate(text, chars, ""))).cast("long")


def line_lost(line: Column, line_words: int) -> Column:
    """Whether a line with a word fails on its own. What is cheap comes first: few lines have their words counted."""
    n = F.greatest(F.regexp_count(line, F.lit(WORD)), F.lit(1))
    lowered = F.lower(line)
    phrase = F.lit(False)
    for p in PHRASES:
        phrase = phrase | F.contains(lowered, F.lit(p))
    divided = F.contains(line, F.lit("|")) | F.rlike(line, F.lit(r"\s[»«•·>/-]\s"))
    navigation = divided & (F.regexp_count(line, F.lit(DIVIDERS)) * 4 >= n) & (n >= 3)
    symbols = count_chars(line, SYMBOLS)
    strewn = (symbols > 1) & (symbols * 2 >= n * 3)
    shouting = F.contains(line, F.lit("!!")) & (F.regexp_count(line, F.lit(SHOUT)) * 3 >= n)
    furniture = (F.char_length(line) <= 400) & phrase & (n <= 30)
    endless = ~F.rlike(line, F.lit(SENTENCE)) & (n > line_words)
    return navigation | strewn | shouting | furniture | endless


def measures(text: Column, line_words: int = 60) -> Column:
    """A struct: n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, and words_lost by the line rules."""
    words = F.regexp_extract_all(text, F.lit(WORD), F.lit(0))
    with_word = F.filter(F.split(text, "\n"), lambda x: F.char_length(F.translate(x, SEPARATORS, "")) > 0)

    def counted(lines: Column) -> Column:
        return F.aggregate(lines, F.lit(0).cast("long"), lambda a, x: a + F.regexp_count(x, F.lit(WORD)))

    def from_lines(lines: Column) -> Column:
        """Words lost are counted, which are in few lines, rather than words left."""

        def from_unique(unique: Column) -> Column:
            again = F.when(F.size(unique) == F.size(lines), F.lit(0).cast("long")).otherwise(counted(lines) - counted(unique))
            bad = F.filter(unique, lambda x: line_lost(x, line_words))
            return F.struct((F.size(lines) - F.size(unique)).cast("long").alias("n_dup_lines"), (again + counted(bad)).alias("lost"))

        return let(F.array_distinct(lines), from_unique)

    return F.struct(
        let(words, lambda w: F.struct(F.size(w).cast("long").alias("n_words"), repeated_words(w).alias("n_repeat_words"))).alias("words"),
        F.char_length(F.translate(text, SEPARATORS, "")).cast("long").alias("word_chars"),
        count_chars(text, SYMBOLS).alias("n_symbols"),
        let(with_word, from_lines).alias("lines"),
    )


def judged(documents: DataFrame, most_lost: float = 0.4, line_words: int = 60, row: bool = False) -> DataFrame:
    """doc_id, the counts, base_failed, words_left and kept, for each row; with row also the row itself, as a struct.

    most_lost: the share of its words that a kept document may lose with its lines.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    carried = [F.struct(*[F.col(f"`{c}`") for c in documents.columns]).alias("row")] if row else []
    m = documents.select("doc_id", measures(text, line_words).alias("m"), *carried)
    flat = m.select(
        "doc_id", F.col("m.words.n_words").alias("n_words"), F.col("m.word_chars").alias("word_chars"), F.col("m.n_symbols").alias("n_symbols"),
        F.col("m.lines.n_dup_lines").alias("n_dup_lines"), F.col("m.words.n_repeat_words").alias("n_repeat_words"), (F.col("m.words.n_words") - F.col("m.lines.lost")).alias("words_left"), *[c for c in ("row",) if row],
    )
    failed = (F.col("n_words") < LEAST_WORDS) | (F.col("n_repeat_words") * 100 > F.col("n_words") * MOST_REPEATED)
    fine = F.col("words_left") >= F.col("n_words") * F.lit(1 - most_lost)
    return flat.withColumn("base_failed", failed).withColumn("kept", ~failed & fine)


def cleaned_text(text: Column, line_words: int = 60) -> Column:
    """The text without the lines that fail; as it is where none does. Of equal lines, blank ones too, the first stays then."""
    with_word = lambda x: F.char_length(F.translate(x, SEPARATORS, "")) > 0

    def from_lines(lines: Column) -> Column:
        good = F.filter(F.array_distinct(lines), lambda x: ~with_word(x) | ~line_lost(x, line_words))
        count = lambda a: F.size(F.filter(a, with_word))
        return let(good, lambda g: F.when(count(g) == count(lines), text).otherwise(F.array_join(g, "\n")))

    return F.when(text.isNull(), text).otherwise(let(F.split(text, "\n"), from_lines))


def clean(documents: DataFrame, line_words: int = 60, **options) -> DataFrame:
    """The rows of documents that are kept, their texts without the lines that fail, all else as it is."""
    kept = judged(documents, line_words=line_words, row=True, **options).filter("kept")
    return kept.select(*[cleaned_text(F.col("row.text"), line_words).alias("text") if c == "text" else F.col("row")[c].alias(c) for c in documents.columns])


def op4_quality(spark, sf_dir: str) -> DataFrame:
    documents = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return judged(documents).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def in_sql(phrases: tuple[str, ...] = PHRASES) -> str:
    """A condition on `low`, a line in small letters, that holds a phrase."""
    return " or ".join(f"contains(low, '{p}')" for p in phrases)


#: Words in equal windows by window functions, lines by distinct lines; patterns that look ahead become conditions on words.
SQL = rf"""
with d as (select row_number() over () as rid, doc_id, coalesce(text, '') as t from documents),
w as (select rid, unnest(ws) as a, unnest(range(len(ws))) as i from (select rid, regexp_extract_all(t, '{WORD}') as ws from d)),
g as (select rid, i, a, lead(a, 1) over o as b, lead(a, 2) over o as c from w window o as (partition by rid order by i)),
twice as (select rid, i from g where c is not null qualify count(*) over (partition by rid, a, b, c) > 1),
again as (select rid, sum(step) as n_repeat_words from (select rid, least(3, coalesce(lead(i) over (partition by rid order by i) - i, 3)) as step from twice) group by rid),
x as (select rid, line, count(*) as copies, regexp_extract_all(line, '{WORD}') as ws, lower(line) as low
      from (select rid, unnest(string_split(t, chr(10))) as line from d) where regexp_matches(line, '{WORD}') group by rid, line),
y as (
  select rid, copies, len(ws) as n,
    ((contains(line, '|') or regexp_matches(line, '[\x20\x09-\x0D][»«•·>/-][\x20\x09-\x0D]'))
       and len(list_filter(ws, lambda v: v in ('|', '»', '«', '•', '·', '>', '/', '-'))) * 4 >= len(ws) and len(ws) >= 3)
    or (length(line) - length(translate(line, '{SYMBOLS}', '')) > 1 and (length(line) - length(translate(line, '{SYMBOLS}', ''))) * 2 >= len(ws) * 3)
    or (contains(line, '!!') and len(list_filter(ws, lambda v: suffix(v, '!!'))) * 3 >= len(ws))
    or (length(line) <= 400 and len(ws) <= 30 and ({in_sql()}))
    or (not regexp_matches(line, '{SENTENCE}') and len(ws) > 60) as bad
  from x),
lines as (select rid, sum(copies - 1) as n_dup_lines, sum(n * (copies - 1) + case when bad then n else 0 end) as lost from y group by rid),
n as (
  select d.doc_id, len(regexp_extract_all(t, '{WORD}'))::bigint as n_words, length(regexp_replace(t, '[\x20\x09-\x0D]', '', 'g'))::bigint as word_chars,
    (length(t) - length(translate(t, '{SYMBOLS}', '')))::bigint as n_symbols, coalesce(n_dup_lines, 0)::bigint as n_dup_lines,
    coalesce(n_repeat_words, 0)::bigint as n_repeat_words, coalesce(lost, 0) as lost
  from d left join lines using (rid) left join again using (rid)),
judged as (select *, n_words < {LEAST_WORDS} or n_repeat_words * 100 > n_words * {MOST_REPEATED} as base_failed from n)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  not base_failed and (n_words - lost)::double >= n_words::double * 0.6::double as kept
from judged"""
