"""Line-first cleaning: rules judge each line, failing lines go, and a document that loses too much text is rejected.

One narrow projection over the text, no shuffle and no Python: lines and words are arrays inside a row, counted by
sorting or hashing, so that the cost of a row is n log n in its length.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import BLANKS, text_or_empty

#: Characters that count as symbols.
SYMBOLS = "#*$%&|<>"

#: Words of a window, and of the shortest document that can pass.
WINDOW, MIN_WORDS = 8, 20

#: A line fails when its share of the kind is above the bound.
MAX_SYMBOLS, MAX_CAPITALS, MAX_BARS = 0.10, 0.60, 0.10

#: A line of so many words needs some mark of punctuation.
BARE_WORDS = 40

#: A document must keep more than this share of its characters in words.
MIN_LEFT = 0.5

#: Signs of a page's furniture that need no language: rights, bullets and arrows between short entries, addresses, code.
FURNITURE = r"[\u00A9\u00AE\u2122]|\([cC]\) *[0-9]{4}"
BULLETS = r"[\u2022\u00B7\u00BB\u203A\u25B6\u25BA\u2192]"
ADDRESS = r"https?://|www\.|[{};] *$"
MAX_ADDRESSED = 12

#: Openings of such lines, by language: English, French, German, Spanish.
BOILERPLATE = (
    r"(?i)^\s*(cookies?\b|accept (all )?cookies|privacy policy|terms of (use|service)|all rights reserved|subscribe\b|sign (in|up)\b|log in\b|share (this|on)\b|skip to\b|read more\b|click here\b|javascript\b"
    r"|accepter (les|tous)\b|politique de confidentialit|mentions l.gales|tous droits r.serv.s|s.abonner\b|se connecter\b|lire la suite|cliquez ici"
    r"|cookies akzeptieren|datenschutz|impressum\b|alle rechte vorbehalten|abonnieren\b|anmelden\b|weiterlesen\b|hier klicken"
    r"|aceptar (las )?cookies|pol.tica de privacidad|aviso legal|todos los derechos reservados|suscr.bete\b|iniciar sesi.n|leer m.s|haga clic)"
)


def line_passes(line: Column) -> Column:
    """The rules of a line: punctuation, navigation and boilerplate."""
    length = F.char_length(line)
    bars = length - F.char_length(F.replace(line, F.lit("|"), F.lit("")))
    signs = F.regexp_count(line, F.lit(r"[#*$%&|<>]"))
    capitals, letters = F.regexp_count(line, F.lit(r"\p{Lu}")), F.regexp_count(line, F.lit(r"\p{L}"))
    words = F.regexp_count(line, F.lit(r"[^\x20\x09-\x0D]+"))
    navigation = (bars >= 2) & (bars > MAX_BARS * words)
    loud = (words >= 5) & (capitals > MAX_CAPITALS * letters)
    listed = (F.regexp_count(line, F.lit(BULLETS)) >= 2) & (words < BARE_WORDS)
    addressed = line.rlike(ADDRESS) & (words < MAX_ADDRESSED)
    bare = (words >= BARE_WORDS) & ~line.rlike(r"[.,;:!?\u2026\u3002\uFF0C\uFF1F\uFF01]")
    return ~(navigation | loud | bare | listed | addressed | line.rlike(FURNITURE) | (signs > MAX_SYMBOLS * length) | line.rlike(BOILERPLATE))


def _hash_steps(words: Column):
    """Hashes of the words, and a step that joins the hash at a place with the one `gap` places on: 1, 2, 4 give windows of 8."""
    w1 = F.transform(words, lambda w: F.xxhash64(w))
    pair = lambda a, gap: F.zip_with(F.slice(a, F.lit(1), F.greatest(F.lit(0), F.size(a) - gap)), F.slice(a, F.lit(1 + gap), F.greatest(F.lit(0), F.size(a) - gap)), lambda x, y: F.xxhash64(x, y))
    return w1, pair


def measured(docs: DataFrame) -> DataFrame:
    """doc_id, the base counts, and kept_chars: characters in words of lines that pass."""
    words = F.filter(F.split("_text", BLANKS), lambda w: w != "")
    lines = F.filter(F.split("_text", "\n"), lambda s: s.rlike(r"[^\x20\x09-\x0D]"))
    w1, pair = _hash_steps(F.col("_words"))
    df = docs.select("doc_id", text_or_empty().alias("_text")).select("doc_id", "_text", words.alias("_words"), lines.alias("_lines"))
    df = df.select("doc_id", "_text", "_lines", F.size("_words").cast("long").alias("n_words"), w1.alias("_h1"))
    df = df.withColumn("_h2", pair(F.col("_h1"), 1)).withColumn("_h4", pair(F.col("_h2"), 2)).withColumn("_h8", pair(F.col("_h4"), 4))
    df = df.withColumn("_again", F.size("_h8") > F.size(F.array_distinct("_h8")))

    # positions of windows whose hash has an equal neighbour in sorted order; their union's length is a sum of capped gaps
    order = F.array_sort(F.transform("_h8", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    df = df.withColumn("_order", F.when(F.col("_again"), order))
    near = lambda i, step: F.coalesce(F.try_element_at("_order", i + 1 + step)["h"], F.lit(None).cast("long"))
    at = F.filter(F.transform("_order", lambda p, i: F.when(p["h"].eqNullSafe(F.when(i > 0, near(i, -1))) | p["h"].eqNullSafe(near(i, 1)), p["i"])), lambda i: i.isNotNull())
    df = df.withColumn("_at", F.when(F.col("_again"), F.sort_array(at)))
    seed = F.struct(F.lit(-1).alias("end"), F.lit(0).cast("long").alias("sum"))

    def cover(acc: Column, i: Column) -> Column:
        end = i + WINDOW
        return F.struct(end.alias("end"), (acc["sum"] + (end - F.greatest(i, acc["end"]))).cast("long").alias("sum"))

    repeat = F.when(F.col("_again"), F.aggregate("_at", seed, cover, lambda acc: acc["sum"])).otherwise(F.lit(0).cast("long"))
    passing = F.array_join(F.filter("_lines", line_passes), "\n")
    solid = lambda c: F.char_length(F.regexp_replace(c, BLANKS, ""))
    return df.select(
        "doc_id", "n_words",
        solid(F.col("_text")).cast("long").alias("word_chars"),
        F.regexp_count("_text", F.lit(r"[#*$%&|<>]")).cast("long").alias("n_symbols"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        repeat.alias("n_repeat_words"),
        solid(passing).cast("long").alias("kept_chars"),
        F.size("_lines").cast("long").alias("n_lines"),
    )


def judged(docs: DataFrame, min_left: float = MIN_LEFT) -> DataFrame:
    """One row a document: counts, base_failed and kept (base passed, and enough of the text is in lines that pass).

    A null text has no words and fails.  An empty table gives an empty result; repeated rows are judged each.
    """
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    kept = ~F.col("base_failed") & (F.col("kept_chars") > min_left * F.col("word_chars"))
    return measured(docs).withColumn("base_failed", failed).withColumn("kept", kept)


def cleaned_text(docs: DataFrame) -> DataFrame:
    """`docs` with only the lines that pass in `text` (null stays null), blank lines kept."""
    keep = F.filter(F.split("text", "\n"), lambda s: ~s.rlike(r"[^\x20\x09-\x0D]") | line_passes(s))
    return docs.withColumn("text", F.array_join(keep, "\n"))
