"""Quality rules: a learned decision list over counts of each text, applied as one ordered Spark expression.

Rules are learned by sequential covering. A rule is a conjunction of thresholds that grows by information gain on two
thirds of the labelled rows and is pruned on the rest; the rows it covers are taken out and the next rule is sought
among what remains, until no rule is precise enough. Only rules for rejection are learned: what no rule fits is kept.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilelake.llm.common import free_name, give_back, sorted_distinct, split_column, text_slices, word_hashes, words_of_column

SYMBOLS = "#*$%&|<>"
COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
EXTRA = ["n_lines", "n_upper", "n_digits", "n_distinct_words"]
#: Bound on labelled rows that the rules are learned from: those of the smallest hashes of doc_id.
TRAIN_ROWS = 20_000

#: Feature: a count, or the share of one count in another.
RATIOS = {
    "n_words": ("n_words", None),
    "mean_word": ("word_chars", "n_words"),
    "symbol_share": ("n_symbols", "n_words"),
    "dup_line_share": ("n_dup_lines", "n_lines"),
    "repeat_share": ("n_repeat_words", "n_words"),
    "upper_share": ("n_upper", "word_chars"),
    "digit_share": ("n_digits", "word_chars"),
    "distinct_share": ("n_distinct_words", "n_words"),
}


_ODD = np.uint64(0x9E3779B97F4A7C15)


def per_text(values: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Sums of values over runs of the given sizes, some of which may be 0."""
    total = np.append(0, np.cumsum(values, dtype=np.int64))
    ends = np.cumsum(sizes)
    return total[ends] - total[ends - sizes]


def distinct_per_text(codes: np.ndarray, sizes: np.ndarray, n_codes: int) -> np.ndarray:
    text = np.repeat(np.arange(len(sizes)), sizes)
    pairs = sorted_distinct(text * max(1, n_codes) + codes)
    return np.bincount(pairs // max(1, n_codes), minlength=len(sizes))


def repeated_words(hashes: np.ndarray, sizes: np.ndarray, window: int = 5) -> np.ndarray:
    """Of each text the words that lie in a window of words which occurs twice or more in it, its first place included.

    hashes are the 64-bit hashes of all texts' words in turn. A window's code has its text's number in it, so that equal
    codes are of one text.
    """
    n = len(hashes) - window + 1
    if n < 2:
        return np.zeros(len(sizes), np.int64)
    text = np.repeat(np.arange(len(sizes)), sizes)
    code = (text[:n].astype(np.uint64) + np.uint64(1)) * _ODD
    for k in range(window):
        code = (code ^ hashes[k : k + n]) * _ODD
        code ^= code >> np.uint64(29)
    inside = np.flatnonzero(text[:n] == text[window - 1 :])
    order = inside[np.argsort(code[inside])]
    same = code[order[1:]] == code[order[:-1]]
    twice = np.zeros(n, bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    edge = np.zeros(len(hashes) + 1, np.int64)
    starts = np.flatnonzero(twice)
    edge[starts] += 1
    edge[starts + window] -= 1
    return per_text(np.cumsum(edge[:-1]) > 0, sizes)


def bytes_per_text(texts: pa.Array, low: int, high: int) -> np.ndarray:
    """How many bytes of each text lie between two values; texts is an Arrow array of strings without nulls."""
    buffers = texts.buffers()
    kind = np.int64 if pa.types.is_large_string(texts.type) else np.int32
    ends = np.frombuffer(buffers[1], kind)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    data = np.frombuffer(buffers[2], np.uint8)[ends[0] : ends[-1]] if buffers[2] and len(texts) else np.empty(0, np.uint8)
    return per_text((data >= low) & (data <= high), np.diff(ends))


def measures(texts) -> list[np.ndarray]:
    """COUNTS and EXTRA of a column of texts; a null text has no words."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    texts = pc.fill_null(texts, "")
    codes, sizes, words = words_of_column(texts, lower=False)
    long = np.fromiter(map(len, map(bytes.decode, words)), np.int64, len(words))
    line_codes, line_sizes, lines = split_column(texts, lambda x: pc.split_pattern(x, "\n"))
    worded = pc.greater(pc.binary_length(pc.ascii_trim_whitespace(lines)), 0).to_numpy(zero_copy_only=False)[line_codes]
    with_words = per_text(worded, line_sizes)
    return [
        sizes,
        per_text(long[codes], sizes),
        pc.count_substring_regex(texts, f"[{SYMBOLS}]").to_numpy(zero_copy_only=False),
        with_words - distinct_per_text(line_codes[worded], with_words, len(lines)),
        repeated_words(word_hashes(words)[codes], sizes),
        with_words,
        bytes_per_text(texts, ord("A"), ord("Z")),
        bytes_per_text(texts, ord("0"), ord("9")),
        distinct_per_text(codes, sizes, len(words)),
    ]


def measure(text: str | None) -> list[int]:
    """COUNTS and EXTRA of one text."""
    return [int(x[0]) for x in measures(pa.array([text], pa.string()))]


def with_counts(docs: DataFrame, keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """keys, COUNTS and EXTRA of each row's whole text; a null text has no words."""
    names = [*COUNTS, *EXTRA]

    def run(batches):
        for batch in text_slices(batches):
            counts = [pa.array(c, pa.int64()) for c in measures(batch.column("text"))]
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in keys), *counts], [*keys, *names])
        give_back()

    source = docs.select(*keys, "text")
    schema = ", ".join(f"`{k}` {source.schema[k].dataType.simpleString()}" for k in keys)
    return source.mapInArrow(run, schema + "".join(f", {n} long" for n in names))


@dataclass(frozen=True)
class Condition:
    feature: str
    at_least: bool
    threshold: float

    def fits(self, table: dict[str, np.ndarray]) -> np.ndarray:
        value = table[self.feature]
        return value >= self.threshold if self.at_least else value <= self.threshold

    def sql(self, prefix: str = "") -> str:
        top, low = RATIOS[self.feature]
        value = f"try_divide({prefix}{top}, {prefix}{low})" if low else f"{prefix}{top}"
        return f"coalesce({value}, 0D) {'>=' if self.at_least else '<='} {self.threshold!r}D"


def ratios(counts: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    """RATIOS in numpy; a share of nothing is 0, as in the SQL form."""
    out = {}
    for name, (top, low) in RATIOS.items():
        base = counts[low].astype(float) if low else np.ones(len(counts[top]))
        out[name] = np.divide(counts[top], base, out=np.zeros(len(base)), where=base != 0)
    return out


def _grow(table, bad, rows, depth, steps=40):
    rule: list[Condition] = []
    while len(rule) < depth:
        p0, n0 = bad[rows].sum(), (~bad[rows]).sum()
        if not p0 or not n0:
            break
        best = (1e-9, None, None)
        for name, column in table.items():
            values = column[rows]
            for cut in np.unique(np.quantile(values, np.linspace(0, 1, steps))):
                for up in (True, False):
                    hit = values >= cut if up else values <= cut
                    p, n = bad[rows][hit].sum(), (~bad[rows][hit]).sum()
                    if p:
                        gain = p * (np.log2(p / (p + n)) - np.log2(p0 / (p0 + n0)))
                        if gain > best[0]:
                            best = (gain, Condition(name, up, float(cut)), hit)
        if best[1] is None:
            break
        rule.append(best[1])
        rows = rows[best[2]]
    return rule


def _covered(table, rule, rows):
    for condition in rule:
        rows = rows[condition.fits({condition.feature: table[condition.feature][rows]})]
    return rows


def learn_rules(
    counts: dict[str, np.ndarray], bad: np.ndarray, seed: int = 7, depth: int = 4, most: int = 12, precision: float = 0.9
) -> list[list[Condition]]:
    """Ordered rules for rejection. A rule is accepted if its precision on rows it was not grown on is high enough."""
    table = ratios(counts)
    rng = np.random.default_rng(seed)
    rows, rules = np.arange(len(bad)), []
    while len(rules) < most and bad[rows].sum() >= 5:
        order = rng.permutation(rows)
        cut = 2 * len(order) // 3
        rule = _grow(table, bad, order[:cut], depth)
        held = order[cut:]

        def worth(r, held=held):
            inside = _covered(table, r, held)
            return (2 * bad[inside].sum() - len(inside)) / max(1, len(inside)) if r else -1.0

        while len(rule) > 1 and worth(rule[:-1]) >= worth(rule):
            rule = rule[:-1]
        inside, tried = _covered(table, rule, held), _covered(table, rule, rows)
        if not rule or not len(inside) or bad[inside].mean() < precision or bad[tried].mean() < precision:
            break
        rules.append(rule)
        rows = np.setdiff1d(rows, tried)
    return rules


def verdict(rules: list[list[Condition]]) -> Column:
    """The decision list as one ordered expression over the count columns: the number of the first rule, else null."""
    expression = "CASE " + " ".join(
        f"WHEN {' AND '.join(c.sql() for c in rule)} THEN {k}" for k, rule in enumerate(rules)
    ) + " END"
    return F.expr(expression if rules else "CAST(NULL AS INT)")


def fit(docs: DataFrame, labels: DataFrame, train_rows: int = TRAIN_ROWS, **options) -> list[list[Condition]]:
    """Rules from about train_rows labelled documents (quality 1 good, 0 bad; null labels are left out), or all if fewer.

    Of several labels for one doc_id the lowest holds. The bound keeps what reaches the driver at about train_rows rows
    of small integers; which rows are taken depends on a hash of doc_id and not on order or partitioning.
    """
    known = labels.where("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.min("quality").alias("_quality"))
    share = train_rows / max(1, known.count())
    chosen = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < int(share * (1 << 20))) if share < 1 else known
    some = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")
    table = with_counts(some, ("doc_id", "_quality")).dropDuplicates(["doc_id"]).orderBy("doc_id").toPandas()
    counts = {c: table[c].to_numpy(np.int64) for c in [*COUNTS, *EXTRA]}
    return learn_rules(counts, table["_quality"].to_numpy() == 0, **options) if len(table) else []


def judged(docs: DataFrame, rules: list[list[Condition]], keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """keys, COUNTS, base_failed, rule (number of the rule that rejects, else null), kept: one row per row of docs.

    Empty and null texts have no words, so base_failed holds for them. base_failed: fewer than 10 words, or more than
    a fifth of the words in repeated windows.
    """
    return (
        with_counts(docs, keys)
        .withColumn("base_failed", F.expr("n_words < 10 OR 100 * n_repeat_words > 20 * n_words"))
        .withColumn("rule", verdict(rules))
        .withColumn("kept", F.expr("NOT base_failed AND rule IS NULL"))
        .select(*keys, *COUNTS, "base_failed", "rule", "kept")
    )


def drop_poor(docs: DataFrame, rules: list[list[Condition]]) -> DataFrame:
    """The rows of docs that are kept, with all their columns, whatever those are called, and without a shuffle.

    The counts are one struct column beside the row, and the decision list filters on it.
    """
    names = [*COUNTS, *EXTRA]
    own = free_name(docs, "_quality")

    @F.arrow_udf("struct<" + ",".join(f"{n}:bigint" for n in names) + ">")
    def counted(text: pa.Array) -> pa.Array:
        parts = [measures(x.column("text")) for x in text_slices([pa.RecordBatch.from_arrays([text], ["text"])])]
        columns = [np.concatenate(c) for c in zip(*parts, strict=True)] if parts else [np.empty(0, np.int64)] * len(names)
        return pa.StructArray.from_arrays([pa.array(c, pa.int64()) for c in columns], names)

    rows = docs.withColumn(own, counted(F.col("text")))
    failed = f"{own}.n_words < 10 OR 100 * {own}.n_repeat_words > 20 * {own}.n_words"
    rejecting = [" AND ".join(c.sql(f"{own}.") for c in rule) for rule in rules]
    return rows.where(f"NOT ({' OR '.join(f'({x})' for x in [failed, *rejecting])})").drop(own)
