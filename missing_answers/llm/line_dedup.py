"""Line dedup with a fixed-depth template tree, in DataFrame operations only.

A line's tokens are what spaces and tabs separate; a token that holds a digit, an at sign or "://" is variable and
becomes <*>. The tree has a level for the token count and one for each of the first `depth` tokens; its leaves hold
the distinct masked lines. In a leaf the line that most documents hold (ties: the largest string) seeds a template:
a line that equals the seed in at least `similarity` of its positions belongs to it and the differing positions are
variable too. The lines that the first template leaves are split once more by their last `depth` tokens, and each part
seeds a template of its own in the same way; a line that fits none is a template of its own. A template found in
`min_docs` documents or more recurs, and its lines are dropped: everywhere, or (keep_first) everywhere but in the
smallest doc_id that has it. A template's lines share a leaf, so only leaves that hold `min_docs` lines or more are
compared; the others have nothing that recurs.

Lines of every length take part; empty lines stay, and lines of fewer than `min_tokens` tokens, which is none by
default. A line is known by two 64-bit hashes of its masked form. Hot templates are split: documents are counted by
(template, doc_id) first, and what is dropped is joined by template and salt.

Null text counts as empty; an empty text has one empty line. Repeated rows of one doc_id count as one document, rows
without a doc_id as one more. Documents never leave; one that loses every line has an empty text. An empty table gives
an empty result. Columns of docs may have any names; in line_dedup's result n_lines and n_dropped replace columns of
docs that have these names, and without_recurring_lines returns docs' columns only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import discard, free_name, written

VARIABLE = "(?<![^ \t])[^ \t]*([0-9@]|://)[^ \t]*"  # tried where a token begins only

WORDS = 1 << 20


def masked(line: Column) -> Column:
    """Cheap tests first: most lines hold nothing to mask and single spaces only."""
    variables = F.when(line.rlike("[0-9@:]"), F.regexp_replace(line, VARIABLE, "<*>")).otherwise(line)
    blanks = variables.contains("\t") | variables.contains("  ")
    return F.trim(F.when(blanks, F.regexp_replace(variables, "[ \t]+", " ")).otherwise(variables))


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n")


def _hashes(m: Column) -> tuple[Column, Column]:
    return F.xxhash64(m), F.xxhash64(F.lit(1), m)


def line_id(m: Column) -> Column:
    a, b = _hashes(m)
    return F.struct(a.alias("a"), b.alias("b"))


def _masked_lines(docs: DataFrame, depth: int, min_tokens: int) -> DataFrame:
    """(doc_id, line, leaf, m): the distinct masked lines of each row that are long enough, and hashes of the line and
    of its leaf."""
    lines = F.array_distinct(F.transform(_lines(F.col("text")), masked))
    spaces = lambda m: F.length(m) - F.length(F.replace(m, F.lit(" "), F.lit("")))
    kept = F.filter(lines, lambda m: (m != "") & (spaces(m) >= min_tokens - 1) if min_tokens > 1 else m != "")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.explode(kept).alias("m"))
    leaf = F.xxhash64(spaces(F.col("m")), F.substring_index("m", " ", depth))
    return rows.select("doc_id", line_id(F.col("m")).alias("line"), leaf.alias("leaf"), "m")


def _in_full_leaves(rows: DataFrame, min_docs: int) -> DataFrame:
    """Rows of all leaves with min_docs rows or more, and few others: a map of 64 bits for each of WORDS parts of the
    hashes is broadcast, whatever the number of leaves, so that no text is exchanged for the rest."""
    word = F.col("leaf").bitwiseAND(F.lit(WORDS - 1))
    bit = F.expr(f"shiftleft(1L, cast(shiftright(leaf, {WORDS.bit_length() - 1}) & 63 AS int))")
    full = rows.groupBy("leaf").agg(F.count("*").alias("n")).where(F.col("n") >= min_docs)
    bits = full.groupBy(word.alias("word")).agg(F.bit_or(bit).alias("bits"))
    found = rows.join(F.broadcast(bits), word == F.col("word"))
    return found.where(F.col("bits").bitwiseAND(bit) != 0).select(rows.columns)


def _templates(distinct: DataFrame, leaf: list[str], similarity: float, min_docs: int) -> DataFrame:
    """(line, template) of the lines that fit the template which the most frequent line of their leaf seeds."""
    tokens = F.split("m", " ")
    seeds = (
        distinct.groupBy(*leaf)
        .agg(F.sum("n").alias("total"), F.count("*").alias("lines"), F.max(F.struct("n", "m", "line")).alias("top"))
        .where((F.col("total") >= min_docs) & (F.col("lines") > 1))
        .select(*leaf, F.split("top.m", " ").alias("seed"), F.col("top.line").alias("template"))
    )
    equal = F.aggregate(
        F.zip_with(tokens, "seed", lambda a, b: F.when(a == b, 1).otherwise(0)), F.lit(0), lambda acc, x: acc + x
    )
    return distinct.join(seeds, leaf).where(equal >= F.ceil(F.lit(similarity) * F.size("seed"))).select("line", "template")


def recurring_lines(
    docs: DataFrame,
    depth: int = 3,
    similarity: float = 0.8,
    min_docs: int = 5,
    min_tokens: int = 1,
    keep_first: bool = False,
    salts: int = 16,
) -> DataFrame:
    """(doc_id, drop_a, drop_b): for each document that loses lines, both hashes of its masked lines that go."""
    parsed = written(_masked_lines(docs, depth, min_tokens), "lines")  # read twice, so texts are parsed once
    rows = written(_in_full_leaves(parsed, min_docs), "full-leaves")
    discard(parsed)
    ending = F.xxhash64(F.substring_index("m", " ", -depth)).alias("ending")
    distinct = written(rows.groupBy("leaf", "line", "m").agg(F.count("*").alias("n")).withColumn("ending", ending), "distinct-lines")
    first = written(_templates(distinct, ["leaf"], similarity, min_docs), "templates")
    second = _templates(distinct.join(first, "line", "left_anti"), ["leaf", "ending"], similarity, min_docs)
    merged = first.unionByName(second).where("line <> template")
    placed = rows.select("doc_id", "line").join(merged, "line", "left").select(
        "doc_id", "line", F.coalesce("template", "line").alias("template"), F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int").alias("salt")
    )
    recurring = (
        placed.groupBy("template", "doc_id").agg(F.lit(1).alias("one")).groupBy("template").agg(
            F.count("*").alias("n"), F.min("doc_id").alias("first_doc")
        )
    ).where(F.col("n") >= min_docs)
    salted = recurring.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    gone = placed.join(salted, ["template", "salt"])
    if keep_first:
        gone = gone.where(~F.col("doc_id").eqNullSafe(F.col("first_doc")))
    return gone.groupBy("doc_id").agg(F.collect_set("line.a").alias("drop_a"), F.collect_set("line.b").alias("drop_b"))


def _deduplicated(docs: DataFrame, options: dict) -> tuple[DataFrame, str]:
    """docs with the kept lines as text and one more column, the kept lines of documents that lose some; its name."""
    name = free_name(docs, "kept_lines")
    gone = recurring_lines(docs, **options).select(F.struct("doc_id", "drop_a", "drop_b").alias(name))
    both = docs.join(gone, docs["doc_id"].cast("long").eqNullSafe(F.col(f"{name}.doc_id")), "left")

    def stays(line: Column) -> Column:
        a, b = _hashes(masked(line))  # the second hash is taken of lines that the first one finds
        return ~(F.array_contains(F.col(f"{name}.drop_a"), a) & F.array_contains(F.col(f"{name}.drop_b"), b))

    rest = [F.col(f"`{c}`") for c in docs.columns]
    kept = F.filter(_lines(docs["text"]), stays)
    return both.select(*rest, F.when(F.col(f"{name}.drop_a").isNotNull(), kept).alias(name)), name


def _joined(docs: DataFrame, name: str) -> Column:
    return F.coalesce(F.array_join(F.col(name), "\n"), F.col("text"), F.lit("")).alias("text")


def line_dedup(docs: DataFrame, **options) -> DataFrame:
    """docs with the kept lines as text, and two more columns: n_lines and n_dropped. Other columns stay as they are."""
    both, name = _deduplicated(docs, options)
    text = F.coalesce(F.col("text"), F.lit(""))
    n_lines = (F.length(text) - F.length(F.replace(text, F.lit("\n"), F.lit(""))) + 1).cast("long")
    n_dropped = F.when(F.col(name).isNull(), F.lit(0)).otherwise(n_lines - F.size(name)).cast("long")
    rest = [_joined(docs, name) if c == "text" else F.col(f"`{c}`") for c in docs.columns if c.lower() not in ("n_lines", "n_dropped")]
    return both.select(*rest, n_lines.alias("n_lines"), n_dropped.alias("n_dropped"))


def without_recurring_lines(docs: DataFrame, **options) -> DataFrame:
    """docs with the kept lines as text; all columns stay."""
    both, name = _deduplicated(docs, options)
    return both.select(*[_joined(docs, name) if c == "text" else F.col(f"`{c}`") for c in docs.columns])
