"""Repetition coverage: how much of a text lies inside repeated word n-grams and repeated lines.

Rolling hashes of several n-gram lengths, taken in numpy over many texts at once, mark the windows
that occur at least twice in their text; the characters they cover are counted once.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from seqshield.llm import bytescan as B

#: Largest share of word characters inside repeated n-grams, by n, their first occurrences included, and inside
#: lines that repeat an earlier one. One repeated line in a short text stays below them.
SHARES = {5: 0.30, 7: 0.26, 10: 0.20}
LINE_SHARE = 0.20
#: Fixed values of the base rules: fewest words, largest percentage of words in repeated 3-word windows, symbols.
LEAST_WORDS, REPEAT_PERCENT, SYMBOLS = 50, 50, b"#*$%&|<>"

FIELDS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "dup_line_chars", *(f"dup_{n}gram_chars" for n in SHARES)]


def measure(block: B.Block) -> dict[str, np.ndarray]:
    """The counts of FIELDS for each text of a block."""
    n, code = block.n, B.codes(block.data)
    start, end = block.words()
    owner, points = block.owner(start), block.code_points()
    chars = points[end] - points[start]
    per_text = lambda at, weight=None: np.bincount(at, weight, n).astype(np.int64)
    symbol = np.zeros(256, bool)
    symbol[list(SYMBOLS)] = True
    out = {"n_words": per_text(owner), "word_chars": per_text(owner, chars), "n_symbols": block.count_of(symbol[block.data])}
    word = B.spans_hash(code, start, end)
    salt = B.mix(np.arange(1, n + 1, dtype=np.uint64))
    for size in (3, *SHARES):
        last = len(word) - size + 1
        covered = np.zeros(len(word) + 1, np.int64)
        if last > 0:
            at = np.flatnonzero(owner[:last] == owner[size - 1 :])
            hot = at[B.repeated(B.spans_hash(word, at, at + size) ^ salt[owner[at]])] if len(at) else at
            covered += np.bincount(hot, minlength=len(covered))
            covered -= np.bincount(hot + size, minlength=len(covered))
        inside = np.cumsum(covered)[:-1] > 0
        if size == 3:
            out["n_repeat_words"] = per_text(owner[inside])
        else:
            out[f"dup_{size}gram_chars"] = per_text(owner[inside], chars[inside])
    line, stop = block.lines()
    begun = np.searchsorted(start, line)
    full = np.searchsorted(start, stop) > begun
    line, stop = line[full], stop[full]
    of = block.owner(line)
    again = B.seen_before(B.spans_hash(code, line, stop) ^ salt[of])
    total = np.zeros(len(word) + 1, np.int64)
    np.cumsum(chars, out=total[1:])
    held = total[np.searchsorted(start, stop)] - total[np.searchsorted(start, line)]
    return out | {"n_dup_lines": per_text(of[again]), "dup_line_chars": per_text(of[again], held[again])}


@F.arrow_udf(T.StructType([T.StructField(f, T.LongType()) for f in FIELDS]))
def repetition(text: pa.Array) -> pa.Array:
    parts = [measure(b) for b in B.blocks(text)]
    return pa.StructArray.from_arrays([pa.array(np.concatenate([p[f] for p in parts]) if parts else [], pa.int64()) for f in FIELDS], FIELDS)


def assess(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, the counts of FIELDS, base_failed and kept.

    A null or empty text has no words, fails the base rules and isn't kept. Repeated rows give repeated
    results; other columns are ignored; no size of text is cut. base_failed: fewer than 50 words, or
    over half of the words in 3-word windows that repeat. kept: no base failure, and no share of
    characters in repeated n-grams or lines above SHARES and LINE_SHARE.
    """
    out = docs.select("doc_id", repetition("text").alias("__m")).select("doc_id", "__m.*")
    failed = (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > REPEAT_PERCENT * F.col("n_words"))
    fine = F.col("dup_line_chars") <= LINE_SHARE * F.col("word_chars")
    for n, share in SHARES.items():
        fine &= F.col(f"dup_{n}gram_chars") <= share * F.col("word_chars")
    return out.withColumn("base_failed", failed).withColumn("kept", ~F.col("base_failed") & fine)


def _covered(size: int) -> str:
    """DuckDB text: words of each text inside n-grams of `size` words that occur twice in it, as CTE c<size>(r, p)."""
    gram = " || ' ' || ".join(["w"] + [f"lead(w, {k}) OVER o" for k in range(1, size)])
    return f"""g{size} AS (SELECT r, p, {gram} AS g FROM w WINDOW o AS (PARTITION BY r ORDER BY p)),
c{size} AS (SELECT DISTINCT r, p + k AS p FROM (SELECT r, p, count(*) OVER (PARTITION BY r, g) AS n FROM g{size} WHERE g IS NOT NULL), range(0, {size}) t(k) WHERE n > 1)"""


def _oracle() -> str:
    chars = ", ".join(f"coalesce(n{n}.v, 0) AS dup_{n}gram_chars" for n in SHARES)
    sums = ",\n".join(f"n{n} AS (SELECT r, CAST(sum(length(w)) AS BIGINT) AS v FROM w JOIN c{n} USING (r, p) GROUP BY r)" for n in SHARES)
    joins = " ".join(f"LEFT JOIN n{n} USING (r)" for n in SHARES)
    fine = " AND ".join([f"dup_line_chars <= {LINE_SHARE}::DOUBLE * word_chars", *(f"dup_{n}gram_chars <= {share}::DOUBLE * word_chars" for n, share in SHARES.items())])
    word = r"'[^\x20\x09-\x0D]+'"
    return f"""WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t FROM documents),
l AS (SELECT r, regexp_extract_all(t, {word}) AS ws FROM d), w AS (SELECT r, unnest(ws) AS w, unnest(range(1, len(ws) + 1)) AS p FROM l),
{', '.join(_covered(n) for n in (3, *SHARES))},
n3 AS (SELECT r, count(*) AS v FROM c3 GROUP BY r), {sums},
x AS (SELECT r, unnest(string_split(t, chr(10))) AS line, generate_subscripts(string_split(t, chr(10)), 1) AS nr FROM d),
y AS (SELECT r, line, row_number() OVER (PARTITION BY r, line ORDER BY nr) AS turn FROM x WHERE regexp_matches(line, {word})),
z AS (SELECT r, count(*) AS n_dup_lines, CAST(sum(length(regexp_replace(line, '[\\x20\\x09-\\x0D]', '', 'g'))) AS BIGINT) AS dup_line_chars FROM y WHERE turn > 1 GROUP BY r),
m AS (SELECT doc_id, len(ws) AS n_words, CAST(coalesce(list_sum(list_transform(ws, lambda s: length(s))), 0) AS BIGINT) AS word_chars, length(t) - length(translate(t, '#*$%&|<>', '')) AS n_symbols,
coalesce(n_dup_lines, 0) AS n_dup_lines, coalesce(n3.v, 0) AS n_repeat_words, coalesce(dup_line_chars, 0) AS dup_line_chars, {chars} FROM d JOIN l USING (r) LEFT JOIN z USING (r) LEFT JOIN n3 USING (r) {joins}),
f AS (SELECT *, n_words < {LEAST_WORDS} OR 100 * n_repeat_words > {REPEAT_PERCENT} * n_words AS base_failed FROM m)
SELECT *, NOT base_failed AND {fine} AS kept FROM f"""


ORACLE = _oracle()
