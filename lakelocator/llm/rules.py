"""Quality rules as a short-circuit cascade, with DataFrame functions only.

Each rule is a condition under which a text fails. On a small sample each rule's rejections are counted and its cost is
measured, as what many evaluations take beyond the same job without a rule; the cascade then asks the rules in order of rejections per cost and stops at the first that fails. The order moves only
the cost: the verdict is that no rule fails.
"""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, WORD

SYMBOLS = "#*$%&|<>"
SPACES = " \t\n\x0b\x0c\r"
#: Rows of the sample, about, and evaluations of a rule on each when it is timed.
SAMPLE, TIMES = 500, 40


def words(text: Column) -> Column:
    """Runs of anything but ASCII white space. All white space becomes blanks first: a split at one plain character needs
    no pattern."""
    for c in SPACES[1:]:
        text = F.replace(text, F.lit(c), F.lit(" "))
    return F.array_remove(F.split(text, " "), "")


def with_counts(df: DataFrame) -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_lines, n_dup_lines and n_repeat_words to rows with a text that isn't null."""
    text = F.col("text")
    df = with_repeats(df.withColumn("_words", words(text)).withColumn("_lines", F.filter(F.split(text, "\n"), lambda x: x.rlike(WORD))))
    counts = {
        "n_words": F.size("_words"),
        "word_chars": F.length(text) - F.regexp_count(text, F.lit(f"[{SPACE}]")),
        "n_symbols": F.regexp_count(text, F.lit(f"[{SYMBOLS}]")),
        "n_lines": F.size("_lines"),
        "n_dup_lines": F.size("_lines") - F.size(F.array_distinct("_lines")),
    }
    return df.withColumns({k: c.cast("long") for k, c in counts.items()}).drop("_words", "_lines")


def with_repeats(df: DataFrame) -> DataFrame:
    """Adds n_repeat_words to rows with an array _words: the words in 3-word windows that occur twice or more. Where the
    windows' hashes all differ there is nothing to find. Otherwise pairs of hash and position are sorted, so that equal
    windows are neighbours, and what the sorted positions of those cover is counted."""
    df = df.withColumn("_h", F.expr("if(size(_words) < 3, array(), transform(slice(_words, 1, size(_words) - 2), (w, i) -> xxhash64(w, get(_words, i + 1), get(_words, i + 2))))"))
    df = df.withColumn("_s", F.expr("if(size(array_distinct(_h)) = size(_h), null, sort_array(transform(_h, (h, i) -> named_struct('h', h, 'p', i))))"))
    df = df.withColumn("_p", F.expr("sort_array(transform(filter(_s, (x, k) -> x.h = get(_s, k - 1).h or x.h = get(_s, k + 1).h), x -> x.p))"))
    covered = "aggregate(zip_with(_p, slice(_p, 2, size(_p)), (a, b) -> least(3, coalesce(b - a, 3))), 0, (n, x) -> n + x)"
    return df.withColumn("n_repeat_words", F.expr(f"coalesce({covered}, 0)").cast("long")).drop("_h", "_s", "_p")


def default_rules() -> dict[str, Column]:
    """name -> the condition under which a text fails; rows have text and what with_counts() adds."""
    text, n = F.col("text"), F.col("n_words")
    count = lambda chars: F.regexp_count(text, F.lit(f"[{chars}]"))
    return {
        "word_length": (F.col("word_chars") < 2 * n) | (F.col("word_chars") > 15 * n),
        "symbols": 10 * F.col("n_symbols") > n,
        "shouting": 100 * count("A-Z") > 40 * F.length(text),
        "digits": 100 * count("0-9") > 30 * F.length(text),
        "exclaims": 5 * count("!") > n,
        "repeated_lines": 100 * F.col("n_dup_lines") > 50 * F.col("n_lines"),
    }


def cascade_order(sample: DataFrame, rules: dict[str, Column]) -> list[str]:
    """Names of the rules, by rejections per second on a sample that has what they read; ties by name. A rule is evaluated
    TIMES times on each row, so that its own work shows beside what any job costs; of two runs the faster counts, and what
    the same job takes without a rule is taken off."""
    few = sample.cache()
    many = few.withColumn("_again", F.explode(F.sequence(F.lit(1), F.lit(TIMES))))
    failing = few.agg(*[F.count_if(fails).alias(f"r{i}") for i, fails in enumerate(rules.values())]).first()

    def seconds(fails: Column) -> float:
        took = []
        for _ in range(2):
            began = time.perf_counter()
            many.agg(F.count_if(fails)).first()
            took.append(time.perf_counter() - began)
        return min(took)

    # the number of the evaluation is in the condition: it can't be computed once a row
    free = seconds(F.col("_again") < 0)
    cost = {name: max(seconds(F.coalesce(fails, F.lit(False)) & (F.length("text") + F.col("_again") > 0)) - free, 1e-6) for name, fails in rules.items()}
    rate = {name: (failing[i] + 1) / cost[name] for i, name in enumerate(rules)}
    few.unpersist()
    return sorted(rules, key=lambda r: (-rate[r], r))


def cascade(rules: dict[str, Column], order: list[str]) -> Column:
    """True if no rule fails; rules after the first that fails aren't evaluated. A condition that is null doesn't fail."""
    out = F.lit(True)
    for name in reversed(order):
        out = F.when(F.coalesce(rules[name], F.lit(False)), F.lit(False)).otherwise(out)
    return out


def quality(docs: DataFrame, rules: dict[str, Column] | None = None, sample: int = SAMPLE) -> DataFrame:
    """(doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept) for each row of docs.

    Null and empty texts have no words and fail the base. Repeated rows get equal verdicts. An empty table gives no rows.
    Further columns are not read. sample: about so many rows, drawn from all of the table, set the order of the rules.
    """
    rules = rules or default_rules()
    own = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    share = min(1.0, sample / max(docs.count(), 1))
    order = cascade_order(with_counts(own.sample(fraction=share, seed=7)), rules)
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    kept = F.when(failed, F.lit(False)).otherwise(cascade(rules, order))
    return with_counts(own).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), kept.alias("kept"))
