"""Quality rules as a bitmask ledger.

Every rule is measured once per text.  The ledger keeps, per document, the measurements and one bit per failed
rule; policies are masks over those bits, so that changing a policy, comparing two, or asking what each rule
costs (`ablation`) are bitwise aggregations over the ledger and never read a text again.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import keep, map_arrow, table

MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_letters", "top_word", "n_pipes", "n_exclaims")
SYMBOLS = "#*$%&|<>"


@dataclass(frozen=True)
class Rule:
    """A rule fails where `failed` (over the measurements) is true; bits are append-only across versions."""

    bit: int
    name: str
    failed: Column | str


RULES = (
    Rule(0, "too_short", "n_words < 50"),
    Rule(1, "repeated_phrases", "100 * n_repeat_words > 50 * n_words"),
    Rule(2, "odd_word_length", "n_words > 0 and (word_chars < 2 * n_words or word_chars > 14 * n_words)"),
    Rule(3, "symbols", "n_words > 0 and 10 * n_symbols > 2 * n_words"),
    Rule(4, "repeated_lines", "n_lines > 3 and 10 * n_dup_lines > 5 * n_lines"),
    Rule(5, "shouting", "n_letters > 0 and 10 * n_upper > 5 * n_letters"),
    Rule(6, "few_letters", "n_words > 0 and 10 * n_letters < 6 * word_chars"),
    Rule(7, "one_word", "n_words > 0 and 10 * top_word > 4 * n_words"),
    Rule(8, "table_cells", "n_words > 0 and 20 * n_pipes > n_words"),
    Rule(9, "exclaims", "n_words > 0 and 10 * n_exclaims > 3 * n_words"),
)
BASE = 0b11


@dataclass(frozen=True)
class Policy:
    """A versioned choice of rules: a document fails when any bit of `mask` is set in its ledger row."""

    version: str
    mask: int


POLICIES = {
    "base": Policy("base", BASE),
    "v1": Policy("v1", BASE | 0b0000111100),
    "v2": Policy("v2", (1 << len(RULES)) - 1),
}
CURRENT = "v2"


def measure(text: str | None) -> tuple[int, ...]:
    """The measurements of one text, in the order of MEASURES.  Null counts as an empty text."""
    if not text:
        return (0,) * len(MEASURES)
    raw = text.encode("utf-8", "surrogatepass")
    words = raw.split()  # bytes.split() cuts at the six ASCII white-space characters and nothing else
    n = len(words)
    spaces = sum(map(text.count, " \t\n\v\f\r"))
    symbols = sum(map(text.count, SYMBOLS))
    lines = [x for x in raw.split(b"\n") if x and not x.isspace()]
    repeats = 0
    if n >= 3:
        ids = {}
        seq = [ids.setdefault(w, len(ids)) for w in words]
        size = len(ids) + 1
        keys = [(a * size + b) * size + c for a, b, c in zip(seq, seq[1:], seq[2:])]
        if len(set(keys)) < len(keys):
            counts = Counter(keys)
            last = 0  # first word not yet counted
            for i, k in enumerate(keys):
                if counts[k] > 1:
                    repeats += i + 3 - max(i, last)
                    last = i + 3
    upper = sum(map(str.isupper, text)) if text != text.lower() else 0
    letters = sum(map(str.isalpha, text))
    top = max(Counter(words).values()) if n else 0
    return (n, len(text) - spaces, symbols, len(lines) - len(set(lines)), repeats, len(lines), upper, letters, top, text.count("|"), text.count("!"))


def measured(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """`row` (all columns of `docs` as a struct) and one LONG column per measure, so that names cannot clash."""
    every = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")
    slim = docs.select(every, F.col(f"`{text_col}`").cast("string").alias("text"))
    schema = T.StructType([slim.schema["row"], *[T.StructField(m, T.LongType()) for m in MEASURES]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = [measure(t.as_py()) for t in b.column("text")]
            cols = [pa.array(c, pa.int64()) for c in zip(*rows)] or [pa.array([], pa.int64())] * len(MEASURES)
            yield pa.RecordBatch.from_arrays([b.column("row"), *cols], ["row", *MEASURES])

    return map_arrow(slim, run, schema)


def failure_bits() -> Column:
    bits = F.lit(0)
    for r in RULES:
        bits = bits.bitwiseOR(F.when(F.expr(r.failed), F.lit(1 << r.bit)).otherwise(F.lit(0)))
    return bits.cast("bigint")


def ledger(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: its id, every measurement and `failed_bits`.

    Null or empty text has all measurements 0 (and fails `too_short`); repeated rows give repeated ledger rows; an
    empty table gives an empty ledger; no other column of `docs` is read.
    """
    m = measured(docs.select(F.col(f"`{id_col}`"), F.col(f"`{text_col}`")), text_col)
    return m.select(F.col("row")[id_col].alias(id_col), *MEASURES, failure_bits().alias("failed_bits"))


def verdict(policy: str = CURRENT, bits: str = "failed_bits") -> Column:
    return F.col(bits).bitwiseAND(F.lit(POLICIES[policy].mask)) == 0


def ablation(rows: DataFrame, policy: str = CURRENT, bits: str = "failed_bits") -> DataFrame:
    """Per rule of a policy: documents it fails, those that it alone fails, and what would be kept without it."""
    mask = POLICIES[policy].mask
    hit = F.col(bits).bitwiseAND(F.lit(mask))
    by_bits = rows.groupBy(hit.alias("hit")).agg(F.count("*").alias("n"))  # at most 2**rules rows
    used = [r for r in RULES if mask >> r.bit & 1]
    rules = F.explode(F.array(*[F.struct(F.lit(r.name).alias("rule"), F.lit(1 << r.bit).alias("b")) for r in used]))
    x = by_bits.select("hit", "n", rules.alias("r")).select("hit", "n", "r.*")
    alone = F.col("hit") == F.col("b")
    kept = F.sum(F.when((F.col("hit") == 0) | alone, F.col("n")).otherwise(0))
    return x.groupBy("rule").agg(
        F.sum(F.when(F.col("hit").bitwiseAND(F.col("b")) != 0, F.col("n")).otherwise(0)).alias("fails"),
        F.sum(F.when(alone, F.col("n")).otherwise(0)).alias("fails_alone"),
        kept.alias("kept_without"),
    )


def keep_good(docs: DataFrame, policy: str = CURRENT, text_col: str = "text") -> DataFrame:
    """The rows of `docs`, all columns, whose text passes the policy.

    Null and empty texts fail; each of several equal rows is judged alike; other columns may have any names.
    """
    bits = failure_bits().bitwiseAND(F.lit(POLICIES[policy].mask))
    return measured(docs, text_col).where(bits == 0).select(*[F.col("row")[c].alias(c) for c in docs.columns])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = stored_ledger(spark, sf_dir)
    base = F.col("failed_bits").bitwiseAND(F.lit(BASE)) != 0
    names = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    return rows.select("doc_id", *names, base.alias("base_failed"), (~base & verdict()).alias("kept"), "failed_bits")


#: Ledgers that this application has stored, by application and input; verdicts and ablations of one input share it.
_STORED: dict[tuple[str, str], DataFrame] = {}


def stored_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = (spark.sparkContext.applicationId, sf_dir)
    if at not in _STORED:
        _STORED[at] = keep(ledger(table(spark, sf_dir, "documents").select("doc_id", "text")), "ledger")
    return _STORED[at]


def ablation_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ablation(stored_ledger(spark, sf_dir))


_TESTS = " + ".join(f"case when {r.failed} then {1 << r.bit} else 0 end" for r in RULES)
SQL = rf"""
with t as (select doc_id, coalesce(text, '') as text, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as words from documents),
w as (select doc_id, unnest(words) as word, generate_subscripts(words, 1) as i from t),
tri as (select doc_id, i, word, lead(word) over o as w2, lead(word, 2) over o as w3 from w window o as (partition by doc_id order by i)),
again as (select doc_id, i, count(*) over (partition by doc_id, word, w2, w3) as n from tri where w3 is not null),
rep as (select doc_id, count(distinct i + k) as n_repeat_words from again, range(3) as s(k) where n > 1 group by doc_id),
top as (select doc_id, max(n) as top_word from (select doc_id, word, count(*) as n from w group by all) group by doc_id),
ln as (select doc_id, count(*) as n_lines, count(*) - count(distinct line) as n_dup_lines
       from (select doc_id, unnest(string_split(text, chr(10))) as line from t) where regexp_matches(line, '[^\x20\x09-\x0D]') group by doc_id),
m as (select doc_id, len(words)::bigint as n_words, length(array_to_string(words, ''))::bigint as word_chars,
        length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::bigint as n_symbols,
        length(regexp_replace(text, '[^\p{{Lu}}]', '', 'g'))::bigint as n_upper, length(regexp_replace(text, '[^\p{{L}}]', '', 'g'))::bigint as n_letters,
        length(regexp_replace(text, '[^|]', '', 'g'))::bigint as n_pipes, length(regexp_replace(text, '[^!]', '', 'g'))::bigint as n_exclaims from t),
a as (select m.*, coalesce(n_dup_lines, 0)::bigint as n_dup_lines, coalesce(n_repeat_words, 0)::bigint as n_repeat_words,
        coalesce(n_lines, 0)::bigint as n_lines, coalesce(top_word, 0)::bigint as top_word
      from m left join rep using (doc_id) left join top using (doc_id) left join ln using (doc_id)),
b as (select *, ({_TESTS})::bigint as failed_bits from a)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (failed_bits & {BASE}) <> 0 as base_failed,
  (failed_bits & {POLICIES[CURRENT].mask | BASE}) = 0 as kept, failed_bits from b
"""

_RULES = ", ".join(f"('{r.name}', {1 << r.bit})" for r in RULES if POLICIES[CURRENT].mask >> r.bit & 1)
ABLATION_SQL = f"""
select rule, count(*) filter (hit & b <> 0) as fails, count(*) filter (hit = b) as fails_alone, count(*) filter (hit = 0 or hit = b) as kept_without
from (select failed_bits & {POLICIES[CURRENT].mask} as hit from ({SQL})), (values {_RULES}) v(rule, b) group by rule
"""
