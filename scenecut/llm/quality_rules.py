"""Quality rules as weak supervision: rules vote or abstain, expectation-maximisation weighs them, the posterior decides."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from scenecut.llm.common import BLANKS, let, settled, word_array

SYMBOLS = "#*$%&|<>"


def _repeat_words(words: Column, width: int) -> Column:
    """Words inside windows of width words that occur twice or more in the array, first occurrence included."""
    n = F.size(words)
    windows = F.transform(F.sequence(F.lit(0), n - width), lambda i: F.struct(F.xxhash64(F.slice(words, i + 1, width)).alias("h"), i.alias("i")))

    def covered(at: Column) -> Column:  # at: sorted starts of repeated windows
        return F.aggregate(
            at, F.struct(F.lit(0).alias("sum"), F.lit(-width).alias("last")), lambda s, i: F.struct((s["sum"] + F.least(i - s["last"], F.lit(width))).alias("sum"), i.alias("last")), lambda s: s["sum"].cast("long")
        )

    def starts(sorted_windows: Column) -> Column:  # equal windows are neighbours now
        def kept(x: Column, k: Column) -> Column:
            same = lambda j: F.get(sorted_windows, j)["h"] == x["h"]
            return F.coalesce(same(k - 1), F.lit(False)) | F.coalesce(same(k + 1), F.lit(False))

        return F.sort_array(F.transform(F.filter(sorted_windows, kept), lambda x: x["i"]))

    return F.when(n > width, let(F.sort_array(windows), lambda s: covered(starts(s)))).otherwise(F.lit(0).cast("long"))


def measures(width: int = 8) -> Column:
    """A struct of counts over the whole column `text` (null: empty). Take it once: bind it by let() or write it before its fields are used."""
    text = F.coalesce("text", F.lit(""))
    line_with_word = F.filter(F.split(text, "\n"), lambda x: F.btrim(x, F.lit(BLANKS)) != "")
    bare = F.translate(text, BLANKS, "")

    def count(words: Column) -> Column:
        return F.struct(
            F.size(words).cast("long").alias("n_words"),
            F.char_length(bare).cast("long").alias("word_chars"),
            (F.char_length(text) - F.char_length(F.translate(text, SYMBOLS, ""))).cast("long").alias("n_symbols"),
            let(line_with_word, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"),
            let(line_with_word, F.size).cast("long").alias("n_lines"),
            _repeat_words(words, width).alias("n_repeat_words"),
            # upper-case ASCII letters and bangs, by what is left when they go
            (F.char_length(text) - F.char_length(F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", ""))).cast("long").alias("n_upper"),
            (F.char_length(text) - F.char_length(F.translate(text, "!?", ""))).cast("long").alias("n_bangs"),
            F.size(F.filter(F.transform(F.sequence(F.lit(1), F.size(words) - 1), lambda i: F.get(words, i) == F.get(words, i - 1)), lambda same: same)).cast("long").alias("n_stutters"),
        )

    counted = F.when(F.btrim(text, F.lit(BLANKS)) == "", F.struct(*[F.lit(0).cast("long").alias(x) for x in FIELDS])).otherwise(let(word_array(F.col("text")), count))
    return counted


FIELDS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_lines", "n_repeat_words", "n_upper", "n_bangs", "n_stutters")


def votes(m: Column) -> list[Column]:
    """Rule votes from measures m: 1 keep, -1 reject, 0 abstain. A rule with nothing to look at abstains.

    Length, word length, case and lack of symbols may speak for a text; the others only object, as the lack of one kind of junk says little.
    """
    c = lambda x: m[x].cast("double")
    n, chars = c("n_words"), c("word_chars")
    some, letters = F.greatest(n, F.lit(1.0)), F.greatest(chars, F.lit(1.0))
    objects = lambda share, at: F.when((n > 0) & (share >= at), -1).otherwise(0).cast("int")
    return [
        F.when(n < 20, -1).when(n >= 50, 1).otherwise(0).cast("int"),
        F.when(n == 0, 0).when((chars / some >= 3) & (chars / some <= 9), 1).when((chars / some < 2) | (chars / some > 14), -1).otherwise(0).cast("int"),
        F.when(n == 0, 0).when(c("n_upper") / letters <= 0.08, 1).when(c("n_upper") / letters >= 0.25, -1).otherwise(0).cast("int"),
        objects(c("n_symbols") / letters, 0.02),
        F.when(n == 0, 0).when(c("n_symbols") <= 0.05 * n, 1).when(c("n_symbols") >= 0.25 * n, -1).otherwise(0).cast("int"),
        objects(c("n_dup_lines") / F.greatest(c("n_lines"), F.lit(1.0)), 0.5),
        objects(c("n_repeat_words") / some, 0.3),
        objects(c("n_bangs") / some, 0.15),
        objects(c("n_stutters") / some, 0.1),
    ]


RULES = 9


@dataclass(frozen=True)
class VoteModel:
    """Share of good texts and, by rule, P(reject | good), P(reject | bad), P(keep | good), P(keep | bad)."""

    prior: float
    rates: tuple[tuple[float, float, float, float], ...]

    def odds(self, rule: int, vote: int) -> float:
        """Log-odds of good that a vote adds."""
        rg, rb, kg, kb = self.rates[rule]
        return math.log(rg / rb) if vote < 0 else math.log(kg / kb) if vote > 0 else 0.0

    def posterior(self, vs: tuple[int, ...]) -> float:
        x = math.log(self.prior / (1 - self.prior)) + sum(self.odds(r, v) for r, v in enumerate(vs))
        return 1 / (1 + math.exp(-x))

    def log_odds(self, vs: list[Column]) -> Column:
        out = F.lit(math.log(self.prior / (1 - self.prior)))
        for r, v in enumerate(vs):
            out = out + F.when(v < 0, self.odds(r, -1)).when(v > 0, self.odds(r, 1)).otherwise(0.0)
        return out


START = VoteModel(0.85, ((0.01, 0.3, 0.9, 0.8),) * RULES)


def fit_votes(patterns: list[tuple[tuple[int, ...], int]], rounds: int = 60, weight: float = 0.1) -> VoteModel:
    """Expectation-maximisation over vote patterns and their counts (at most 3^rules of them, whatever the corpus).

    Given the hidden quality, rules vote independently; an abstention is no evidence. Each rate is held near its start by prior counts of weight
    times all texts, the share of good ones by as many as there are texts, so the fit is the same for a table and for any multiple of it. A rule never counts against its meaning. No patterns: the start.
    """
    total = sum(k for _, k in patterns)
    model, hold = START, weight * total
    for _ in range(rounds if total else 0):
        good = 0.0
        seen = [[0.0] * 4 for _ in range(RULES)]
        for vs, k in patterns:
            p = model.posterior(vs)
            good += k * p
            for r, v in enumerate(vs):
                if v:
                    at = 0 if v < 0 else 2
                    seen[r][at] += k * p
                    seen[r][at + 1] += k * (1 - p)
        rates = []
        for s, first in zip(seen, START.rates, strict=True):
            rg, rb, kg, kb = ((x + hold * f) / ((good if j % 2 == 0 else total - good) + hold) for j, (x, f) in enumerate(zip(s, first, strict=True)))
            rates.append((min(rg, rb), rb, max(kg, kb), kb))
        model = VoteModel((good + START.prior * total) / (2 * total), tuple(rates))
    return model


def fit(measured: DataFrame, m: Column) -> VoteModel:
    """The model of the texts with measures m. Only counts of vote patterns (at most 3^9 rows) come to the driver."""
    counted = measured.select(let(m, lambda x: F.array(*votes(x))).alias("v")).groupBy("v").count().collect()
    return fit_votes(sorted((tuple(r[0]), r[1]) for r in counted))


def failed(m: Column) -> Column:
    """Under 20 words, or over 30 % of them in 8-word windows that the text holds twice."""
    return (m["n_words"] < 20) | (100 * m["n_repeat_words"] > 30 * m["n_words"])


def posterior(m: Column, model: VoteModel) -> Column:
    return 1 / (1 + F.exp(-model.log_odds(votes(m))))


def judged(docs: DataFrame, threshold: float = 0.5) -> DataFrame:
    """(doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words LONG, base_failed BOOLEAN, posterior DOUBLE, kept BOOLEAN), a row for
    each row of docs(doc_id, text), measured once, into the shared folder.

    kept: not base_failed, and posterior quality at least threshold. Null text is empty and fails; repeated rows are judged alike; an empty table
    gives none. All of it is JVM expressions; no text is shuffled.
    """
    measured = settled(docs.select("doc_id", measures().alias("m")))
    m = F.col("m")
    p = posterior(m, fit(measured, m))
    own = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    return measured.select("doc_id", *[m[x].alias(x) for x in own], failed(m).alias("base_failed"), p.alias("posterior"), (~failed(m) & (p >= threshold)).alias("kept"))


def accepted(docs: DataFrame, threshold: float = 0.5) -> DataFrame:
    """The rows of docs that are kept, columns unchanged. Texts are measured twice, for the model and for the verdict, rather than written in between."""
    model = fit(docs, measures())
    return docs.where(let(measures(), lambda m: ~failed(m) & (posterior(m, model) >= threshold)))
