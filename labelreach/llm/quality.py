"""Quality rules by distribution divergence: how far a text's character classes and common words lie from language references.

Each text yields two histograms: its characters by class, and its words over the common words of a language plus one
bin for all others. Their Jensen-Shannon distance (square root of the divergence in bits) to every language reference is
taken, and the nearest reference counts. A text is rejected when it fails the base rules, or when a histogram that is
long enough to mean something (``min_chars``, ``min_words``) lies beyond its limit. Everything stays in JVM expressions
over one row: no shuffle, no state, so a third of all rows in one source changes nothing.

Defined cases: null text has no words and fails the base rules; an empty or white-space text likewise; a text under a
guard's length is not judged by that histogram; repeated rows give repeated results; an empty table gives an empty
result; extra columns pass through, unless they bear a name of a result column, which then replaces them.

Word windows are compared by 64-bit hash: two different windows of one text coincide with a chance under 1e-9 for
texts of 100,000 words.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Common words by descending frequency.
COMMON_WORDS = {
    "en": ["the", "of", "and", "to", "a", "in", "is", "that", "it", "for", "was", "on", "with", "be", "as"],
    "de": ["der", "die", "und", "in", "den", "von", "zu", "das", "mit", "sich", "des", "auf", "für", "ist", "im"],
    "fr": ["de", "la", "le", "et", "les", "des", "en", "un", "du", "une", "que", "est", "pour", "qui", "dans"],
    "es": ["de", "la", "que", "el", "en", "y", "los", "se", "del", "las", "un", "por", "con", "no", "una"],
}
# Share of all words that are common words, standing free of punctuation.
COMMON_SHARE = 0.22
# Characters of each class, and their shares in running prose (the last bin: all other characters).
CLASSES = {"lower": "abcdefghijklmnopqrstuvwxyz", "upper": "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "digit": "0123456789", "space": " \t\n\x0b\f\r", "mark": ".,;:!?'\"()-", "symbol": "#*$%&|<>"}
CLASS_SHARES = {
    "en": [0.780, 0.020, 0.006, 0.165, 0.026, 0.001, 0.002],
    "de": [0.755, 0.025, 0.006, 0.150, 0.025, 0.001, 0.038],
    "fr": [0.705, 0.018, 0.005, 0.162, 0.028, 0.001, 0.081],
    "es": [0.720, 0.018, 0.005, 0.160, 0.026, 0.001, 0.070],
}


@dataclass(frozen=True)
class QualityLimits:
    """Guards and limits; a distance is between 0 and 1."""

    min_words: int = 50
    max_repeat_percent: int = 50
    min_chars: int = 200
    char_limit: float = 0.20
    word_guard: int = 200
    word_limit: float = 0.34


LIMITS = QualityLimits()


def word_reference(lang: str) -> list[float]:
    """Shares of the common words, falling with rank as 1/rank, and of the rest."""
    weights = [1 / (i + 1) for i in range(len(COMMON_WORDS[lang]))]
    return [COMMON_SHARE * w / sum(weights) for w in weights] + [1 - COMMON_SHARE]


def _distance(counts: Column, reference: list[float]) -> Column:
    """Jensen-Shannon distance of a histogram of counts to reference shares; null for an empty histogram."""
    total = F.aggregate(counts, F.lit(0).cast("long"), lambda a, x: a + x)
    half = lambda share, mid: F.when(share > 0, share * F.log2(share / mid)).otherwise(0.0)

    def term(count: Column, q: Column) -> Column:
        p = count / total
        return half(p, (p + q) / 2) + half(q, (p + q) / 2)

    ref = F.array(*[F.lit(float(x)) for x in reference])
    bits = F.aggregate(F.zip_with(counts, ref, term), F.lit(0.0), lambda a, x: a + x) / 2
    return F.when(total > 0, F.sqrt(F.greatest(bits, F.lit(0.0))))


def _repeat_words(words: Column, windows: Column, ordered: Column) -> Column:
    """Words covered by windows that occur twice or more; ``ordered`` has (hash, position), sorted."""
    m = F.size(ordered)
    same = lambda i, j: F.coalesce(F.get(ordered, i)["h"] == F.get(ordered, j)["h"], F.lit(False))
    at = F.filter(F.sequence(F.lit(0), m - 1), lambda i: same(i, i - 1) | same(i, i + 1))
    starts = F.array_sort(F.transform(at, lambda i: F.get(ordered, i)["i"]))
    state = F.struct(F.lit(-3).alias("last"), F.lit(0).alias("n"))
    step = lambda a, x: F.struct(x.alias("last"), (a["n"] + F.least(F.lit(3), x - a["last"])).alias("n"))
    return F.when(m > 0, F.aggregate(starts, state, step, lambda a: a["n"])).otherwise(0)


def quality_rules(docs: DataFrame, text: str = "text", limits: QualityLimits = LIMITS) -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, char_distance, word_distance, base_failed, kept."""
    made = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "char_distance", "word_distance", "base_failed", "kept"]
    own = [c for c in docs.columns if c not in made]
    t = F.coalesce(F.col(text), F.lit(""))
    df = docs.select(*own, F.array_remove(F.split(t, "[\\x20\\x09-\\x0D]+"), "").alias("_words"), F.transform(F.filter(F.split(t, "\n"), lambda x: x.rlike("[^\\x20\\x09-\\x0D]")), lambda x: F.xxhash64(x)).alias("_lines"), *[_among(t, name).alias(f"_k_{name}") for name in CLASSES], F.length(t).cast("long").alias("_chars"))
    everywhere = sorted({w for ws in COMMON_WORDS.values() for w in ws})
    n = F.size("_words")
    df = df.select(
        "*",
        F.when(n >= 3, F.transform(F.sequence(F.lit(0), n - 3), lambda i: F.xxhash64(F.col("_words")[i], F.col("_words")[i + 1], F.col("_words")[i + 2]))).otherwise(F.array().cast("array<bigint>")).alias("_windows"),
        F.concat(F.lit("|"), F.array_join(F.filter("_words", lambda w: w.isin(everywhere)), "||"), F.lit("|")).alias("_common"),
    )
    repeated = F.size(F.array_distinct("_windows")) < F.size("_windows")
    none = F.array().cast("array<struct<h:bigint,i:int>>")
    df = df.withColumn("_ordered", F.when(repeated, F.sort_array(F.transform("_windows", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))).otherwise(none))
    count = lambda w: ((F.length("_common") - F.length(F.replace(F.col("_common"), F.lit(f"|{w}|"), F.lit("")))) / F.lit(len(w) + 2)).cast("long")
    df = df.withColumns({f"_n_{i}": count(w) for i, w in enumerate(everywhere)})
    place = {w: i for i, w in enumerate(everywhere)}
    hist = {}
    for lang, ws in COMMON_WORDS.items():
        named = [F.col(f"_n_{place[w]}") for w in ws]
        hist[lang] = F.array(*named, n.cast("long") - sum(named[1:], named[0]))
    bins = [F.col(f"_k_{name}") for name in CLASSES]
    classes = F.array(*bins, F.col("_chars") - sum(bins[1:], bins[0]))
    df = df.withColumns({"_classes": classes} | {f"_hist_{k}": v for k, v in hist.items()})
    df = df.select(
        *own,
        n.cast("long").alias("n_words"),
        (F.col("_chars") - F.col("_k_space")).alias("word_chars"),
        F.col("_k_symbol").alias("n_symbols"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        _repeat_words(F.col("_words"), F.col("_windows"), F.col("_ordered")).cast("long").alias("n_repeat_words"),
        F.least(*[_distance(F.col("_classes"), CLASS_SHARES[k]) for k in CLASS_SHARES]).alias("char_distance"),
        F.least(*[_distance(F.col(f"_hist_{k}"), word_reference(k)) for k in COMMON_WORDS]).alias("word_distance"),
        F.col("_chars"),
    )
    base = (F.col("n_words") < limits.min_words) | (100 * F.col("n_repeat_words") > limits.max_repeat_percent * F.col("n_words"))
    far = ((F.col("_chars") >= limits.min_chars) & (F.col("char_distance") > limits.char_limit)) | ((F.col("n_words") >= limits.word_guard) & (F.col("word_distance") > limits.word_limit))
    # Always true, but not deterministic to the optimizer: it keeps a filter on the verdict above this projection, where
    # the measures are columns, instead of copying their expressions into the scan's filter.
    here = F.monotonically_increasing_id() >= 0
    return df.withColumns({"base_failed": base, "kept": here & ~base & ~F.coalesce(far, F.lit(False))}).drop("_chars")


def _among(text: Column, name: str) -> Column:
    """Characters of a text that belong to a class: what is left when runs of others go, or runs of it where it is frequent."""
    body = "".join(f"\\x{ord(c):02X}" for c in CLASSES[name])
    if name in ("lower", "space"):
        return (F.length(text) - F.length(F.regexp_replace(text, f"[{body}]+", ""))).cast("long")
    return F.length(F.regexp_replace(text, f"[^{body}]+", "")).cast("long")


def oracle(limits: QualityLimits = LIMITS) -> str:
    """DuckDB SQL of the query's columns."""
    quote = lambda s: "'" + s.replace("'", "''") + "'"
    within = lambda chars: f"length(t) - length(translate(t, {quote(chars)}, ''))" if chars.isprintable() else "length(t) - length(regexp_replace(t, '[\\x20\\x09-\\x0D]', '', 'g'))"

    def distance(counts: list[str], total: str, reference: list[float]) -> str:
        terms = []
        for c, q in zip(counts, reference, strict=True):
            p = f"(({c})::DOUBLE / {total})"
            terms.append(f"(CASE WHEN ({c}) > 0 THEN {p} * log2({p} / (({p} + {q!r}) / 2)) ELSE 0 END + {q!r} * log2({q!r} / (({p} + {q!r}) / 2)))")
        return f"CASE WHEN {total} > 0 THEN sqrt(greatest(({' + '.join(terms)}) / 2, 0)) END"

    everywhere = sorted({w for ws in COMMON_WORDS.values() for w in ws})
    place = {w: i for i, w in enumerate(everywhere)}
    counts = ", ".join(f"len(list_filter(w, lambda x: x = {quote(x)})) AS c{i}" for i, x in enumerate(everywhere))
    classes = ", ".join(f"{within(chars)} AS k{i}" for i, chars in enumerate(CLASSES.values()))
    rest = "length(t) - " + " - ".join(f"k{i}" for i in range(len(CLASSES)))
    chars = [distance([f"k{i}" for i in range(len(CLASSES))] + [rest], "length(t)", CLASS_SHARES[k]) for k in CLASS_SHARES]
    words = []
    for lang, ws in COMMON_WORDS.items():
        own = [f"c{place[w]}" for w in ws]
        words.append(distance([*own, f"len(w) - {' - '.join(own)}"], "len(w)", word_reference(lang)))
    return f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t FROM documents),
s AS (SELECT *, regexp_extract_all(t, '[^\\x20\\x09-\\x0D]+') AS w,
  list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS ls FROM d),
win AS (SELECT rid, unnest(range(1, len(w) - 1)) AS i, w FROM s WHERE len(w) >= 3),
g AS (SELECT rid, i, w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] AS x FROM win),
rep AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, x) AS c FROM g) WHERE c > 1),
cov AS (SELECT rid, count(DISTINCT p) AS n FROM (SELECT rid, unnest([i, i + 1, i + 2]) AS p FROM rep) GROUP BY rid),
b AS (SELECT s.*, coalesce(cov.n, 0) AS rw, {counts}, {classes} FROM s LEFT JOIN cov USING (rid)),
j AS (SELECT *, least({', '.join(chars)}) AS cd, least({', '.join(words)}) AS wd,
  len(w) < {limits.min_words} OR 100 * rw > {limits.max_repeat_percent} * len(w) AS bad FROM b)
SELECT doc_id, len(w)::BIGINT AS n_words, (length(t) - k3)::BIGINT AS word_chars, k5::BIGINT AS n_symbols,
  (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines, rw::BIGINT AS n_repeat_words, bad AS base_failed,
  NOT bad AND NOT coalesce((length(t) >= {limits.min_chars} AND cd > {limits.char_limit}) OR (len(w) >= {limits.word_guard} AND wd > {limits.word_limit}), false) AS kept
FROM j"""
