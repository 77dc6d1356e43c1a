"""Quality rules: a threshold table compiled into one Spark projection.

Every rule is a ratio of two counted features and an allowed range; the table
becomes a single boolean expression over counts computed by built-in functions.
No user function, no shuffle.

Defined results: a null text counts as empty (all counts 0, ``base_failed``);
a ratio with a zero denominator passes no lower bound above 0; rows with a null
or repeated ``doc_id`` are judged row by row; other columns of the input are
never read, so clashing names do no harm.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WINDOW = 8
BLANKS = " \t\n\x0b\f\r"
SYMBOLS = "#*$%&|<>"

# Frequent function words of the four languages of the corpus.
STOP_WORDS = (
    "the of and to in is that it for as was with be by on not he are this or his from at which but have an had they you"
    " le la les de des du et en un une que qui est dans pour par sur pas au avec ne se il ce"
    " der die das und in den von zu mit sich des auf für ist im dem nicht ein eine als auch es an"
    " el los las y a que en del se un por con una su para no al lo como más o"
).split()


@dataclass(frozen=True)
class Rule:
    """``low_pct <= 100 * numerator / denominator <= high_pct`` must hold."""

    name: str
    numerator: str
    denominator: str
    low_pct: int | None = None
    high_pct: int | None = None


RULES = (
    Rule("mean_word_length", "word_chars", "n_words", 200, 2500),
    Rule("symbols_per_word", "n_symbols", "n_words", None, 10),
    Rule("exclamations_per_word", "n_bangs", "n_words", None, 20),
    Rule("stop_words", "n_stop_words", "n_words", 2, None),
    Rule("repeated_lines", "n_dup_lines", "n_lines", None, 45),
)


def let(value: Column, body) -> Column:
    """Evaluate ``value`` once and bind it inside ``body``."""
    return F.transform(F.array(value), body)[0]


def pinned(value: Column) -> Column:
    """``value``, in a projection that filters stay above.

    A filter pushed through these projections would evaluate the word array
    once per element instead of once per row.
    """
    return F.when(F.monotonically_increasing_id() >= 0, value)


def word_array(text: Column) -> Column:
    """Maximal runs of characters other than the six ASCII blanks."""
    return F.filter(F.split(text, r"[\x20\x09-\x0D]+"), lambda w: w != "")


def _covered_by_repeats(words: Column) -> Column:
    """Words inside windows whose content occurs at least twice: sort the
    windows with their places, keep those equal to a neighbour, and add up the
    union of the intervals they cover."""
    windows = F.sort_array(F.transform(
        F.sequence(F.lit(0), F.size(words) - WINDOW),
        lambda i: F.struct(F.array_join(F.slice(words, i + 1, WINDOW), " ").alias("g"), i.alias("p"))))

    def repeats(a: Column) -> Column:
        same = lambda x, k: F.coalesce(F.get(a, k)["g"] == x["g"], F.lit(False))
        return F.sort_array(F.transform(F.filter(a, lambda x, k: same(x, k - 1) | same(x, k + 1)), lambda x: x["p"]))

    start = F.struct(F.lit(-WINDOW).alias("last"), F.lit(0).alias("n"))
    return F.aggregate(
        let(windows, repeats), start,
        lambda acc, p: F.struct(p.alias("last"), (acc["n"] + F.least(F.lit(WINDOW), p - acc["last"])).alias("n")),
        lambda acc: acc["n"])


def features(docs: DataFrame, text: str = "text", keep: list[str] | None = None) -> DataFrame:
    """Counts for every row; ``keep`` lists the input columns carried along."""
    kept = [docs[c] for c in (["doc_id"] if keep is None else keep)]
    t = F.coalesce(docs[text], F.lit(""))
    base = docs.select(*kept, t.alias("_t"), word_array(t).alias("_w"),
                       F.filter(F.split(t, "\n", -1), lambda s: F.translate(s, BLANKS, "") != "").alias("_l"))
    n = F.size("_w")
    hashed = F.transform(
        F.sequence(F.lit(0), n - WINDOW),
        lambda i: F.xxhash64(*[F.get(F.col("_w"), i + k) for k in range(WINDOW)]))
    base = base.select("*", F.when(n >= WINDOW, hashed).otherwise(F.array().cast("array<bigint>")).alias("_h"))
    # Equal windows have equal hashes, so a text whose hashes all differ repeats none.
    repeated = F.size(F.array_distinct("_h")) < F.size("_h")
    long = lambda c: c.cast("long")
    count_of = lambda chars: F.length("_t") - F.length(F.translate("_t", chars, ""))
    return base.select(
        *[c for c in base.columns if c not in ("_t", "_w", "_l", "_h")],
        pinned(long(n)).alias("n_words"),
        long(F.length(F.translate("_t", BLANKS, ""))).alias("word_chars"),
        long(count_of(SYMBOLS)).alias("n_symbols"),
        long(count_of("!")).alias("n_bangs"),
        long(F.size("_l")).alias("n_lines"),
        long(F.size("_l") - F.size(F.array_distinct("_l"))).alias("n_dup_lines"),
        long(F.when(repeated, _covered_by_repeats(F.col("_w"))).otherwise(0)).alias("n_repeat_words"),
        long(F.size(F.filter("_w", lambda w: F.lower(w).isin(STOP_WORDS)))).alias("n_stop_words"))


def base_failed() -> Column:
    return (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))


def verdict(rules=RULES) -> Column:
    """The rule table as one boolean expression over the counts."""
    ok = F.lit(True)
    for r in rules:
        hundred, whole = 100 * F.col(r.numerator), F.col(r.denominator)
        if r.low_pct is not None:
            ok = ok & (hundred >= r.low_pct * whole)
        if r.high_pct is not None:
            ok = ok & (hundred <= r.high_pct * whole)
    return ok


def judge(docs: DataFrame, rules=RULES, keep: list[str] | None = None) -> DataFrame:
    """Counts plus ``base_failed`` and ``kept`` for every row of ``docs``."""
    return features(docs, keep=keep).withColumns({"base_failed": base_failed(), "kept": ~base_failed() & verdict(rules)})


def filter_documents(docs: DataFrame, rules=RULES) -> DataFrame:
    """The rows of ``docs`` that pass, with all their columns unchanged."""
    whole = docs.select(docs["text"].alias("text"), F.struct(*[docs[c] for c in docs.columns]).alias("_row"))
    return judge(whole, rules, keep=["_row"]).where("kept").select("_row.*")


def contract(docs: DataFrame) -> DataFrame:
    return judge(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def oracle(rules=RULES) -> str:
    """DuckDB SQL for the rows of ``contract``."""
    stops = ", ".join(f"'{w}'" for w in sorted(set(STOP_WORDS)))
    checks = [f"100 * {r.numerator} >= {r.low_pct} * {r.denominator}" for r in rules if r.low_pct is not None]
    checks += [f"100 * {r.numerator} <= {r.high_pct} * {r.denominator}" for r in rules if r.high_pct is not None]
    return f"""
with d as (select doc_id, coalesce(text, '') as t,
                  regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') as w from documents),
n as (select doc_id, t, w, len(w)::bigint as n_words,
             list_filter(string_split(t, chr(10)), lambda s: regexp_matches(s, '[^\\x20\\x09-\\x0D]')) as l from d),
win as (select doc_id, i, array_to_string(w[i:i + {WINDOW - 1}], ' ') as g
        from (select doc_id, w, unnest(range(1, greatest(len(w) - {WINDOW - 2}, 1))) as i from n)),
rep as (select doc_id, g from win group by doc_id, g having count(*) > 1),
cov as (select doc_id, count(distinct i + k) as n_repeat_words
        from (select win.doc_id, win.i from win join rep on win.doc_id = rep.doc_id and win.g = rep.g),
             (select unnest(range(0, {WINDOW})) as k) group by doc_id),
f as (select n.doc_id, n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::bigint as word_chars,
        len(regexp_extract_all(t, '[#*$%&|<>]'))::bigint as n_symbols,
        len(regexp_extract_all(t, '!'))::bigint as n_bangs, len(l)::bigint as n_lines,
        (len(l) - len(list_distinct(l)))::bigint as n_dup_lines,
        coalesce(n_repeat_words, 0)::bigint as n_repeat_words,
        len(list_filter(w, lambda x: lower(x) in ({stops})))::bigint as n_stop_words
      from n left join cov on n.doc_id = cov.doc_id),
b as (select *, n_words < 20 or 100 * n_repeat_words > 30 * n_words as base_failed from f)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       not base_failed and {' and '.join(checks)} as kept from b"""
