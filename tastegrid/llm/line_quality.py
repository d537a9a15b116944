"""Quality rules, line first: every line is judged alone, failing lines are taken out, and a document that loses too much
of its text is rejected.

Only DataFrame functions. One pass over the documents, no shuffle: all counts of a document are made inside its row, so
neither a hot source nor a group of copies matters, and a very long text costs n log n in its own row.

Defined cases. Null or empty text: all counts 0, base_failed true, kept false. Nulls in other columns are carried along.
Repeated rows are judged one by one and alike. An empty table gives an empty table. Columns of the input that have the
name of a measure are replaced by the measure; all others, whatever their names, pass through untouched, as they are packed
into one column meanwhile. Blank lines break no rule and stay in the cleaned text.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import WS_CHARS, WS_CLASS, strip_ws, words_of

#: Fixed: characters that count as symbols.
SYMBOLS = "#*$%&|<>"
#: Fixed: a line of prose ends with one of these, closing quotes and brackets allowed after it.
TERMINAL = r"[.!?…:;。！？][\"'”’»)\]]*$"
#: Fixed: words that begin a line that leads elsewhere, marks that separate links, and phrases that every page of a site repeats.
NAVIGATION = r"^(home|menu|next|previous|back|top|share|tweet|login|sign in|sign up|search|skip to content|read more)\b"
SEPARATORS = "|»›•·"
BOILERPLATE = ("all rights reserved", "cookie policy", "privacy policy", "terms of use", "terms of service", "enable javascript", "subscribe to our newsletter", "lorem ipsum", "powered by", "copyright ©", "click here to")


@dataclass(frozen=True)
class LineRules:
    """short_words: a line of fewer words needs terminal punctuation. symbol_share: symbols per word character from which a
    line is not prose. nav_words, separators: a line of so few words, or with so many separators, can be navigation.
    keep_share: least share of the characters of non-blank lines that must survive."""

    short_words: int = 5
    symbol_share: float = 0.1
    nav_words: int = 6
    separators: int = 3
    keep_share: float = 0.5


def count_of(text: Column, chars: str) -> Column:
    """Number of these ASCII characters in a text."""
    return F.octet_length(F.regexp_replace(text, "[^" + chars + "]+", ""))


def has_words(line: Column, n: int) -> Column:
    """True if a line has n words or more; reads no further than these."""
    gap, word = WS_CLASS, r"[^\x20\x09-\x0D]"
    return F.rlike(line, F.lit(f"^{gap}*(?:{word}+{gap}+){{{n - 1}}}{word}"))


def failing(line: Column, low: Column, rules: LineRules) -> Column:
    """True for a non-blank line that breaks a rule; low is the line in lower case."""
    symbols = count_of(line, SYMBOLS)
    punctuation = ~has_words(line, rules.short_words) & ~F.rlike(F.rtrim(line), F.lit(TERMINAL))
    symbolic = (symbols > 0) & (symbols > rules.symbol_share * F.length(strip_ws(line)))
    links = reduce(lambda a, b: a + b, ((F.octet_length(line) - F.octet_length(F.replace(line, F.lit(x), F.lit("")))) / len(x.encode()) for x in SEPARATORS))
    navigation = (~has_words(line, rules.nav_words + 1) & F.rlike(F.ltrim(low), F.lit(NAVIGATION))) | (links >= rules.separators)
    boilerplate = reduce(lambda a, b: a | b, (F.contains(low, F.lit(x)) for x in BOILERPLATE))
    return punctuation | symbolic | navigation | boilerplate


def covered(places: Column) -> Column:
    """Length of the union of [p, p + 2] over ascending places."""
    steps = F.transform(places, lambda p, k: F.least(F.lit(3), F.coalesce(F.get(places, k + 1) - p, F.lit(3))))
    return F.aggregate(steps, F.lit(0).cast("long"), lambda total, step: total + step)


def line_quality(docs: DataFrame, rules: LineRules = LineRules(), text: str = "text") -> DataFrame:
    """docs with n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words (long), base_failed, kept, cleaned_text (the
    lines that passed) and line_share (their share of characters).

    Repeated windows: each window is hashed, and the upper 44 bits are packed with its position into longs that sort as
    primitives; neighbours that agree are candidates, and only these are compared by the whole hash. In a text of more than
    a million words every window is a candidate."""
    names = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "line_share", "cleaned_text")
    full, own = F.col("_full"), [c for c in docs.columns if c.lower() not in names]
    source = F.struct(*[F.col(f"`{c}`") for c in own]) if own else F.struct(F.lit(0).alias("none"))
    begun = docs.select(source.alias("_doc"), F.coalesce(F.col(text), F.lit("")).alias("_full"), words_of(F.col(text)).alias("_words"))
    words = F.col("_words")
    low = (1 << 20) - 1
    window = lambda i: F.xxhash64(F.get(words, i), F.get(words, i + 1), F.get(words, i + 2))
    packed = F.transform(words, lambda w, i: F.xxhash64(w, F.get(words, i + 1), F.get(words, i + 2)).bitwiseAND(F.lit(~low)).bitwiseOR(i.cast("long")))
    none = F.array().cast("array<bigint>")
    step = begun.withColumn("_packed", F.when(F.size(words) <= low, F.sort_array(packed)).otherwise(none))
    line = F.col("_packed")
    like = lambda x, j: F.shiftrightunsigned(x.bitwiseXOR(F.get(line, j)), 20) == 0
    step = step.withColumn("_twins", F.filter(line, lambda x, j: like(x, j - 1)))
    near = F.when(F.size("_twins") == 0, none).otherwise(F.filter(line, lambda x, j: F.coalesce(like(x, j - 1), F.lit(False)) | F.coalesce(like(x, j + 1), F.lit(False))))
    near = F.transform(near, lambda x: x.bitwiseAND(F.lit(low)).cast("int"))
    step = step.withColumn("_near", F.when(F.size(words) <= low, near).otherwise(F.sequence(F.lit(0), F.size(words) - 3)))
    step = step.withColumn("_pairs", F.sort_array(F.transform("_near", lambda i: F.struct(window(i).alias("h"), i.alias("i")))))
    pairs = F.col("_pairs")
    same = lambda x, j: F.coalesce(x["h"] == F.get(pairs, j)["h"], F.lit(False))
    twice = F.filter(pairs, lambda x, j: same(x, j - 1) | same(x, j + 1))
    step = step.withColumn("_places", F.sort_array(F.transform(twice, lambda x: x["i"])))
    blank = lambda x: F.btrim(x, F.lit(WS_CHARS)) == ""
    step = step.withColumn("_low", F.transform(F.split(full, "\n"), lambda x: F.struct(x.alias("x"), F.lower(x).alias("low"))))
    step = step.withColumn("_all", F.transform("_low", lambda x: F.struct(x["x"].alias("x"), blank(x["x"]).alias("blank"), (blank(x["x"]) | ~failing(x["x"], x["low"], rules)).alias("ok"))))
    step = step.withColumn("_lines", F.filter("_all", lambda x: ~x["blank"]))
    # a row number that measures refer to: a filter on them is not pushed further down, where each column it needs would be
    # written out in full inside it, again for each use
    step = step.withColumns({"_good": F.filter("_lines", lambda x: x["ok"]), "_at": F.monotonically_increasing_id()})
    size = lambda some: F.aggregate(some, F.lit(0).cast("long"), lambda total, x: total + F.length(x["x"]))
    step = step.withColumns({
        "n_words": F.size(words).cast("long"),
        "word_chars": F.length(strip_ws(full)).cast("long"),
        "n_symbols": count_of(full, SYMBOLS).cast("long"),
        "n_dup_lines": (F.size("_lines") - F.size(F.array_distinct(F.transform("_lines", lambda x: x["x"])))).cast("long"),
        "n_repeat_words": F.when(F.col("_at") >= 0, covered(F.col("_places"))),
        "line_share": size("_good") / F.greatest(size("_lines"), F.lit(1)),
        "cleaned_text": F.array_join(F.transform(F.filter("_all", lambda x: x["ok"]), lambda x: x["x"]), "\n"),
    })
    step = step.withColumn("base_failed", (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")))
    step = step.withColumn("kept", ~F.col("base_failed") & (F.col("line_share") >= rules.keep_share))
    return step.select(*(["_doc.*"] if own else []), *names)


def cleaned(docs: DataFrame, rules: LineRules = LineRules(), text: str = "text", n_chars: str | None = "n_chars") -> DataFrame:
    """The documents that are kept, without their failing lines; a column n_chars, where there is one, gets the new length.
    Columns that have the name of a measure are kept as they are."""
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"), F.col(text).alias("text"))
    judged = line_quality(packed, rules).filter("kept")
    new = {text: F.col("cleaned_text")} | ({n_chars: F.length("cleaned_text").cast(docs.schema[n_chars].dataType)} if n_chars in docs.columns else {})
    return judged.select(*[new[c].alias(c) if c in new else F.col(f"doc.`{c}`") for c in docs.columns])


#: The same in DuckDB.
SQL = """
WITH d AS (SELECT doc_id, coalesce(text, '') AS t, row_number() OVER () AS r FROM documents),
w AS (SELECT r, x.w, x.i FROM (SELECT r, regexp_extract_all(t, '[^\\x20\\x09-\\x0D]+') AS ws FROM d), unnest(ws) WITH ORDINALITY AS x(w, i)),
win AS (SELECT r, i, w AS a, lead(w) OVER p AS b, lead(w, 2) OVER p AS c FROM w WINDOW p AS (PARTITION BY r ORDER BY i)),
hot AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, a, b, c) AS n FROM win WHERE c IS NOT NULL) WHERE n > 1),
rep AS (SELECT r, count(DISTINCT i + k) AS n FROM hot, range(3) AS s(k) GROUP BY r),
wc AS (SELECT r, count(*) AS n, sum(length(w)) AS chars FROM w GROUP BY r),
l AS (SELECT r, unnest(string_split(t, chr(10))) AS x FROM d),
l2 AS (SELECT r, x, length(regexp_extract_all(x, '[^\\x20\\x09-\\x0D]+')) AS nw, length(regexp_replace(x, '[\\x20\\x09-\\x0D]', '', 'g')) AS tight,
  length(x) - length(regexp_replace(x, '[#*$%&|<>]', '', 'g')) AS sym, length(x) - length(regexp_replace(x, '[|»›•·]', '', 'g')) AS links,
  lower(x) AS low FROM l WHERE regexp_matches(x, '[^\\x20\\x09-\\x0D]')),
l3 AS (SELECT r, x, (nw < 5 AND NOT regexp_matches(rtrim(x, ' '), '""" + TERMINAL.replace("'", "''") + """'))
  OR sym > 0.1 * tight OR (nw <= 6 AND regexp_matches(ltrim(low, ' '), '""" + NAVIGATION + """')) OR links >= 3
  OR regexp_matches(low, '""" + "|".join(BOILERPLATE) + """') AS bad FROM l2),
lc AS (SELECT r, count(*) - count(DISTINCT x) AS dup, sum(CASE WHEN bad THEN 0 ELSE length(x) END) / greatest(sum(length(x)), 1) AS share FROM l3 GROUP BY r),
m AS (SELECT doc_id, coalesce(wc.n, 0)::BIGINT AS n_words, coalesce(wc.chars, 0)::BIGINT AS word_chars,
  (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols, coalesce(lc.dup, 0)::BIGINT AS n_dup_lines,
  coalesce(rep.n, 0)::BIGINT AS n_repeat_words, coalesce(lc.share, 0) AS share
  FROM d LEFT JOIN wc USING (r) LEFT JOIN lc USING (r) LEFT JOIN rep USING (r))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AS base_failed,
  NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AND share >= 0.5 AS kept FROM m
"""
