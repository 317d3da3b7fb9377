"""Quality rules as a short-circuit cascade, ordered by what a sample says of their cost and rejections.

Every rule is a JVM expression that is true where a text fails. Rules look at the text or at its words; the words are found
once for all rules, when the first rule that wants them is reached. On a sample each rule is timed and its verdicts
are kept; the order is greedy: next comes the rule that rejects most, per second, of what the rules
before it leave, where the first rule of words also pays for finding them. The cascade is one CASE WHEN in that order, so a text
is looked at until its first failure. The order changes the time only, never the verdict, which is that of all the rules.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents

SAMPLE_ROWS = 4096


def words_of(text: Column) -> Column:
    return F.regexp_extract_all(text, F.lit(r"[^\x00-\x20]+"), F.lit(0))


# rules of the text and its words


def empty(text: Column, w: Column) -> Column:
    return ~text.rlike(r"[^\x00-\x20]")


def symbols(text: Column, w: Column, share: float = 0.05, least: int = 5) -> Column:
    n = F.length(text) - F.length(F.regexp_replace(text, r"[#$%&*|]+", ""))
    return (n >= least) & (n > share * F.length(text))


def capitals(text: Column, w: Column, share: float = 0.3, least: int = 20) -> Column:
    n = F.length(F.regexp_replace(text, r"[^\p{Lu}]+", ""))
    return (n >= least) & (n > share * F.length(text))


def stutter(text: Column, w: Column, share: float = 0.2, least: int = 8) -> Column:
    same = F.size(F.filter(w, lambda x, i: x == F.get(w, i - 1)))
    return (same >= least) & (same > share * F.size(w))


def few_words(text: Column, w: Column, share: float = 0.1, least: int = 50) -> Column:
    return (F.size(w) >= least) & (F.size(F.array_distinct(w)) < share * F.size(w))


def word_length(text: Column, w: Column, shortest: float = 2.0, longest: float = 15.0, least: int = 20) -> Column:
    mean = F.length(F.array_join(w, "")) / F.greatest(F.size(w), F.lit(1))
    return (F.size(w) >= least) & ((mean < shortest) | (mean > longest))


def line_repeats(text: Column, w: Column, share: float = 0.5, least: int = 6) -> Column:
    lines = F.split(text, "\n")
    n = F.size(lines)
    return (n >= least) & (n - F.size(F.array_distinct(lines)) > share * n)


RULES: dict[str, Callable[[Column, Column], Column]] = {f.__name__: f for f in (empty, symbols, capitals, stutter, few_words, word_length, line_repeats)}
#: Rules that look at the words.
OF_WORDS = frozenset({"stutter", "few_words", "word_length"})


def with_words(text: Column, f: Callable[[Column], Column]) -> Column:
    """f of the text's words, which are found once however often f uses them."""
    return F.get(F.transform(F.array(words_of(text)), f), F.lit(0))


@dataclass
class Measured:
    name: str
    seconds: float
    rejects: float
    """Share of what the rules before it leave."""


def cascade_order(docs: DataFrame, rules: dict | None = None, text_col: str = "text", sample_rows: int = SAMPLE_ROWS, seed: int = 11, of_words: frozenset[str] = OF_WORDS) -> list[Measured]:
    """The rules in the order to apply them. The sample is the only thing that is bounded; it has about `sample_rows`
    rows whatever the size of the table. With an empty table, or where nothing fails, the order given stays."""
    rules = rules or RULES
    total = docs.select().count()
    text = docs.select(F.col(text_col).cast("string").alias("text"))
    sample = text.where("text IS NOT NULL").sample(False, min(1.0, sample_rows / max(1, total)), seed).select("text", words_of(F.col("text")).alias("w")).persist()
    t, w = F.col("text"), F.col("w")
    try:
        flags = np.array(sample.select([f(t, w).cast("int").alias(n) for n, f in rules.items()]).collect(), dtype=bool).reshape(-1, len(rules))

        def seconds(c: Column) -> float:
            begin = time.perf_counter()
            sample.agg(F.count_if(c)).collect()
            return time.perf_counter() - begin

        nothing = seconds(t == "")
        cost = [max(1e-4, seconds(f(t, w)) - nothing) for f in rules.values()]
        finding = max(1e-4, seconds(F.size(words_of(t)) < 0) - nothing) if of_words & {*rules} else 0.0
    finally:
        sample.unpersist()
    left, names, out = np.ones(len(flags), bool), list(rules), []
    todo = list(range(len(names)))
    while todo:
        gain = {r: (flags[left, r].mean() if left.any() else 0.0) for r in todo}
        price = {r: cost[r] + (finding if names[r] in of_words else 0.0) for r in todo}
        best = max(todo, key=lambda r: (gain[r] / price[r], -r))
        out.append(Measured(names[best], price[best], float(gain[best])))
        if names[best] in of_words:
            finding = 0.0
        left &= ~flags[:, best]
        todo.remove(best)
    return out


def cascade(text: Column, order: list[str], rules: dict | None = None, of_words: frozenset[str] = OF_WORDS) -> Column:
    """Name of the first rule of the order that the text fails; null if it passes all. A null text fails 'empty'."""
    rules = rules or RULES
    at = next((i for i, name in enumerate(order) if name in of_words), len(order))

    def chain(case, names: list[str], w: Column | None):  # noqa: ANN001, ANN202
        for name in names:
            case = case.when(rules[name](text, w), F.lit(name))
        return case

    case = chain(F.when(text.isNull(), F.lit("empty")), order[:at], None)
    return case.otherwise(with_words(text, lambda w: chain(F, order[at:], w))) if at < len(order) else case


def quality_verdicts(docs: DataFrame, rules: dict | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, keep) of every row of docs, in which keep is false if any rule rejects the text.

    A null text and one without words are rejected. Repeated rows give repeated verdicts, a null id stays null, an
    empty table gives an empty result, other columns are not looked at, and texts are read whole.
    """
    order = [m.name for m in cascade_order(docs, rules, text_col)]
    return docs.select(F.col(id_col).alias("doc_id"), cascade(F.col(text_col).cast("string"), order, rules).isNull().alias("keep"))


def keep_good(docs: DataFrame, rules: dict | None = None, text_col: str = "text") -> DataFrame:
    """The rows of docs, all columns, that no rule rejects."""
    order = [m.name for m in cascade_order(docs, rules, text_col)]
    return docs.where(cascade(F.col(text_col).cast("string"), order, rules).isNull())


def op3_quality_cascade(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_verdicts(documents(spark, sf_dir))


#: True where no rule rejects `text`.
KEEP_SQL = r"""coalesce(
      regexp_matches(text, '[^\x00-\x20]')
  AND NOT (length(text) - length(translate(text, '#$%&*|', '')) >= 5 AND length(text) - length(translate(text, '#$%&*|', '')) > 0.05 * length(text))
  AND NOT (length(regexp_replace(text, '[^\p{Lu}]+', '', 'g')) >= 20 AND length(regexp_replace(text, '[^\p{Lu}]+', '', 'g')) > 0.3 * length(text))
  AND NOT (same >= 8 AND same > 0.2 * len(w))
  AND NOT (len(w) >= 50 AND len(list_distinct(w)) < 0.1 * len(w))
  AND NOT (len(w) >= 20 AND (length(regexp_replace(text, '[\x00-\x20]+', '', 'g')) / greatest(len(w), 1) < 2.0 OR length(regexp_replace(text, '[\x00-\x20]+', '', 'g')) / greatest(len(w), 1) > 15.0))
  AND NOT (len(string_split(text, chr(10))) >= 6 AND len(string_split(text, chr(10))) - len(list_distinct(string_split(text, chr(10)))) > 0.5 * len(string_split(text, chr(10)))), false)"""


def verdict_sql(docs: str = "documents") -> str:
    return rf"""
SELECT *, {KEEP_SQL} AS keep FROM (
  SELECT *, CASE WHEN len(w) > 1 THEN len(list_filter(range(2, len(w) + 1), lambda i: w[i] = w[i - 1])) ELSE 0 END AS same
  FROM (SELECT *, regexp_extract_all(text, '[^\x00-\x20]+') AS w FROM {docs}))
"""


OP3_SQL = f"SELECT doc_id, keep FROM ({verdict_sql()})"
