"""Quality rules as a bitmask ledger.

Each rule is evaluated once per document. The ledger row keeps the measurements and one long whose bit ``b`` is set
when the rule of bit ``b`` failed. Policies are versioned masks over those bits, so trying another policy, or asking
what a rule alone removes, needs no second look at the texts: both are bitwise aggregations of the ledger.

Everything here is DataFrame or SQL functions. The measurements pass through a generator (``inline``), which keeps the
optimizer from copying the costly expression into every predicate that uses it.

Defined cases: null or blank text has no words, all measurements 0, and fails ``few_words``; a null doc_id is kept as
null; repeated rows give repeated ledger rows; an empty table gives an empty ledger; columns other than doc_id and text
are ignored, and measurement names that clash with them do no harm, as the ledger is built from those two alone.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from eventfacets.llm.common import WHITE_SQL, table

#: Characters that count as symbols.
SYMBOLS = "#*$%&|<>"

#: Words of the text from 5-word windows that occur twice or more; g holds the windows, s sorts them with their places,
#: q has the places of those with an equal neighbour, and each place adds what its window covers before the next one.
_REPEATED = """
get(transform(array(transform(sequence(0, size(w) - 5), i -> array_join(slice(w, i + 1, 5), ' '))), g ->
  CASE WHEN size(array_distinct(g)) = size(g) THEN 0 ELSE
    get(transform(array(array_sort(transform(g, (x, i) -> named_struct('x', x, 'i', i)))), s ->
      get(transform(array(array_sort(filter(
            transform(s, (e, j) -> CASE WHEN get(s, j - 1).x <=> e.x OR get(s, j + 1).x <=> e.x THEN e.i END),
            p -> p IS NOT NULL))), q ->
        aggregate(transform(q, (p, j) -> CASE WHEN j + 1 < size(q) THEN least(5, get(q, j + 1) - p) ELSE 5 END),
                  0, (a, b) -> a + b)), 0)), 0)
  END), 0)
"""

_MEASURES = f"""
transform(array(named_struct(
    't', coalesce({{text}}, ''),
    'w', filter(split(coalesce({{text}}, ''), '{WHITE_SQL}'), x -> x <> ''),
    'l', filter(split(coalesce({{text}}, ''), '\\\\n'), x -> x rlike '[^\\\\x20\\\\x09-\\\\x0D]'))), v ->
  named_struct(
    'n_words', cast(size(v.w) AS bigint),
    'word_chars', cast(length(translate(v.t, concat(' ', char(9), char(10), char(11), char(12), char(13)), '')) AS bigint),
    'n_symbols', cast(length(v.t) - length(translate(v.t, '{SYMBOLS}', '')) AS bigint),
    'n_lines', cast(size(v.l) AS bigint),
    'n_dup_lines', cast(size(v.l) - size(array_distinct(v.l)) AS bigint),
    'n_shouts', cast(length(v.t) - length(translate(v.t, '!', '')) AS bigint),
    'n_repeat_words', cast(get(transform(array(v.w), w -> CASE WHEN size(w) < 5 THEN 0 ELSE {_REPEATED} END), 0) AS bigint)))
"""

MEASURES = ("n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_shouts", "n_repeat_words")


@dataclass(frozen=True)
class Rule:
    bit: int
    name: str
    fails: str  # SQL over the measurements


#: The bits never change their meaning; a new rule takes a new bit.
RULES = (
    Rule(0, "few_words", "n_words < 10"),
    Rule(1, "repeated_windows", "100 * n_repeat_words > 20 * n_words"),
    Rule(2, "symbol_share", "100 * n_symbols > 8 * word_chars"),
    Rule(3, "repeated_lines", "n_dup_lines >= 3 AND 100 * n_dup_lines > 30 * n_lines"),
    Rule(4, "shouting", "100 * n_shouts > 5 * word_chars"),
    Rule(5, "long_words", "word_chars > 20 * n_words"),
)
BASE = 0b11


@dataclass(frozen=True)
class Policy:
    version: str
    mask: int  # a document goes if any of these bits is set


POLICIES = {
    "base": Policy("base", BASE),
    "v1": Policy("v1", BASE | 0b11100),
    "strict": Policy("strict", BASE | 0b111100),
}


def ledger(docs: DataFrame, rules: tuple[Rule, ...] = RULES, keep: tuple[str, ...] = ("doc_id",), text: str = "text") -> DataFrame:
    """The columns of keep, the measurements, and fail_bits."""
    measured = docs.select(*keep, F.expr(f"inline({_MEASURES.format(text=f'`{text}`')})"))
    bits = " | ".join(f"CASE WHEN {r.fails} THEN {1 << r.bit}L ELSE 0L END" for r in rules) or "0L"
    return measured.select(*keep, *MEASURES, F.expr(bits).alias("fail_bits"))


def passes(policy: Policy, bits: str = "fail_bits"):
    return F.col(bits).bitwiseAND(F.lit(policy.mask)) == 0


def ablation(rows: DataFrame, policy: Policy, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Per rule of a policy: documents it fails, those that only it fails, and what the policy keeps without it.

    One pass over the ledger: it is first summed by masked bits, of which there are at most 2 to the number of rules.
    """
    masked = rows.groupBy(F.col("fail_bits").bitwiseAND(F.lit(policy.mask)).alias("bits")).agg(
        F.count(F.lit(1)).alias("n"), F.sum("n_words").alias("words"), F.bit_or("fail_bits").alias("seen_bits")
    )
    out = []
    for r in (r for r in rules if policy.mask >> r.bit & 1):
        b, rest = F.lit(1 << r.bit), F.lit(policy.mask & ~(1 << r.bit))
        fails, alone, kept = F.col("bits").bitwiseAND(b) != 0, F.col("bits") == b, F.col("bits").bitwiseAND(rest) == 0
        out.append(F.struct(F.lit(policy.version).alias("policy"), F.lit(r.name).alias("rule"), *(F.coalesce(F.sum(F.when(c, F.col(v))), F.lit(0)).alias(a) for a, c, v in (("n_failed", fails, "n"), ("n_only_this", alone, "n"), ("n_kept_without", kept, "n"), ("words_kept_without", kept, "words")))))
    return masked.agg(F.array(*out).alias("all")).select(F.inline("all"))


def keep_documents(docs: DataFrame, policy: Policy = POLICIES["v1"]) -> DataFrame:
    """The rows that pass, with all their columns."""
    names = docs.columns
    whole = docs.select(F.struct(*(F.col(f"`{c}`") for c in names)).alias("doc_row"), F.col("text").alias("doc_text"))
    rows = ledger(whole, keep=("doc_row",), text="doc_text")
    return rows.where(passes(policy)).select(*(F.col("doc_row").getField(c).alias(c) for c in names))


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = ledger(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return rows.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        (~passes(POLICIES["base"])).alias("base_failed"), passes(POLICIES["v1"]).alias("kept"), "fail_bits",
    )


OP1_SQL = r"""
WITH base AS (
  SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t,
         list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l
  FROM documents),
win AS (SELECT rid, i, array_to_string(w[i:i+4], ' ') AS g FROM (SELECT rid, w, unnest(range(1, len(w) - 3)) AS i FROM base)),
hit AS (SELECT rid, i FROM win QUALIFY count(*) OVER (PARTITION BY rid, g) > 1),
rep AS (SELECT rid, count(DISTINCT i + k) AS n FROM hit, (SELECT unnest(range(0, 5)) AS k) GROUP BY rid),
m AS (
  SELECT doc_id, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
         (length(t) - length(translate(t, '#*$%&|<>', '')))::BIGINT AS n_symbols, len(l)::BIGINT AS n_lines,
         (len(l) - len(list_distinct(l)))::BIGINT AS n_dup_lines, (length(t) - length(replace(t, '!', '')))::BIGINT AS n_shouts,
         coalesce(n, 0)::BIGINT AS n_repeat_words
  FROM base LEFT JOIN rep USING (rid)),
f AS (
  SELECT *, (CASE WHEN n_words < 10 THEN 1 ELSE 0 END + CASE WHEN 100 * n_repeat_words > 20 * n_words THEN 2 ELSE 0 END
    + CASE WHEN 100 * n_symbols > 8 * word_chars THEN 4 ELSE 0 END + CASE WHEN n_dup_lines >= 3 AND 100 * n_dup_lines > 30 * n_lines THEN 8 ELSE 0 END
    + CASE WHEN 100 * n_shouts > 5 * word_chars THEN 16 ELSE 0 END + CASE WHEN word_chars > 20 * n_words THEN 32 ELSE 0 END)::BIGINT AS fail_bits
  FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (fail_bits & 3) <> 0 AS base_failed,
       (fail_bits & 31) = 0 AS kept, fail_bits
FROM f
"""
