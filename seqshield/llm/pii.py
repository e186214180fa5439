"""Personal data: exact patterns, and terms that give away the people behind them.

Patterns find e-mail and IP addresses, card and phone numbers; their values are the protected entities.
The corpus then says what a term in a text with an entity reveals. With N texts, of which df hold entity
or term and n hold both, the term reveals PMI = ln(N n / (df_entity df_term)) of the
IC = ln(N / df_entity) that the entity carries. A term whose share PMI / IC passes a threshold discloses
the entity: past REMOVE it goes; past GENERALISE it is replaced by the narrowest class of terms that
discloses less. The classes of a term are the terms with its first three characters, those with its first
character, and all numbers or all words; df of a class counts the texts that hold any of its terms.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter
from collections.abc import Iterator
from itertools import chain

import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from seqshield.llm.common import pieces, row_number_once, stage

KINDS = ("email", "ip", "card", "phone")
#: Shortest term.
LEAST_CHARS = 3
#: Shares of the entity's information from which a term is generalised or removed.
GENERALISE, REMOVE = 0.90, 0.98
#: Terms that a worker counts before it passes them on; bounds its memory.
HELD = 400_000
#: Kinds of method spans, by how much of the term stays: three characters, one, whether it is a number, nothing.
COVERS = ("stem", "initial", "class", "gone")
#: Keys with more than a share 1 / HOT of a table's rows are joined by broadcast; there are fewer than HOT.
HOT = 1024

_LOCAL = re.compile(r"[A-Za-z0-9._%+-]+\Z")
_LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+")
# a match can begin inside a run of digits only if it can begin at its first
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_WORD = re.compile(r"\S+")
_EDGE = ".,;:!?()[]{}<>\"'*#$%&|"


def _digits(text: str) -> str:
    return "".join(c for c in text if "0" <= c <= "9")


def luhn(digits: str) -> bool:
    doubled = (2 * int(c) - 9 * (c > "4") for c in digits[-2::-2])
    return (sum(map(int, digits[-1::-2])) + sum(doubled)) % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """Each '@' is tried once, from the start of the run of local characters before it."""
    out, floor, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > floor and text[start - 1] in _LOCAL_CHARS:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            out.append((start, m.end()))
            floor = m.end()
        at = text.find("@", max(at + 1, floor))
    return out


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) in code points, by kind as in KINDS and then by start."""
    out = [("email", a, b) for a, b in emails(text)]
    out += [("ip", *m.span()) for m in _IP.finditer(text) if all(int(p[-4:]) <= 255 and not p[:-4].strip("0") for p in m[0].split("."))]
    for m in _CARD.finditer(text):
        digits = _digits(m[0])
        if 16 <= len(digits) <= 19 and luhn(digits):
            out.append(("card", *m.span()))
    out += [("phone", *m.span()) for m in _PHONE.finditer(text) if 8 <= len(_digits(m[0])) <= 15]
    return out


def _hash(text: str) -> int:
    h = xxhash.xxh64_intdigest(text.encode(), 42)
    return h - (1 << 64) if h >= 1 << 63 else h


def _joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def classes(term: str) -> tuple[str, str, str]:
    """Names of the classes of a lower-case term, the narrowest first; each starts with a character that no term has."""
    return "\0" + term[:3], "\1" + term[:1], "\2" + ("0" if "0" <= term[:1] <= "9" else "a")


def entities_and_terms(text: str, spans: list[tuple[str, int, int]]) -> tuple[list[int], list[tuple[int, str, list[int], list[int]]]]:
    """The distinct entities of a text, and (term, head, starts, ends) for all its terms outside every entity."""
    found: dict[str, list[tuple[int, int]]] = {}
    taken, at, past = sorted((a, b) for _, a, b in spans), 0, 0
    for m in _WORD.finditer(text):
        word, (s, e) = m[0], m.span()
        core = word.strip(_EDGE)
        s += len(word) - len(word.lstrip(_EDGE))
        e = s + len(core)
        # past is the furthest end of the entities that start before the word's end
        while at < len(taken) and taken[at][0] < e:
            past = max(past, taken[at][1])
            at += 1
        if len(core) >= LEAST_CHARS and past <= s:
            found.setdefault(core.lower(), []).append((s, e))
    entities = {_hash(f"{kind}:{text[a:b].lower()}") for kind, a, b in spans}
    return sorted(entities), [(_hash(t), t[:3], [a for a, _ in at], [b for _, b in at]) for t, at in found.items()]


_TERMS = pa.list_(pa.struct([("term", pa.int64()), ("head", pa.string()), ("starts", pa.list_(pa.int32())), ("ends", pa.list_(pa.int32()))]))
_TERMS_TYPE = T.ArrayType(T.StructType([T.StructField("term", T.LongType()), T.StructField("head", T.StringType()), T.StructField("starts", T.ArrayType(T.IntegerType())), T.StructField("ends", T.ArrayType(T.IntegerType()))]))
_FOUND = T.StructType([*(T.StructField(f"n_{k}", T.LongType()) for k in KINDS), T.StructField("base", T.StringType()), T.StructField("base_sha256", T.StringType()), T.StructField("entities", T.ArrayType(T.LongType())), T.StructField("terms", _TERMS_TYPE)])


@F.arrow_udf(_FOUND)
def detect(text: pa.Array) -> pa.Array:
    rows = []
    for t in pieces(text):
        spans = base_spans(t) if t else []
        joined = _joined(spans)
        count = Counter(k for k, _, _ in spans)
        held, terms = entities_and_terms(t, spans) if spans else ([], [])
        rows.append((*(count[k] for k in KINDS), joined, hashlib.sha256(joined.encode()).hexdigest(), held, [dict(zip(("term", "head", "starts", "ends"), x)) for x in terms]))
    kinds = [pa.int64()] * 4 + [pa.string(), pa.string(), pa.list_(pa.int64()), _TERMS]
    columns = list(zip(*rows)) or [[]] * len(kinds)
    return pa.StructArray.from_arrays([pa.array(list(c), k) for c, k in zip(columns, kinds)], [*(f"n_{k}" for k in KINDS), "base", "base_sha256", "entities", "terms"])


def long_enough(term: str) -> bool:
    return len(term) >= LEAST_CHARS


def _frequencies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: Counter[str] = Counter()

    def out() -> pa.RecordBatch:
        batch = pa.RecordBatch.from_arrays([pa.array([_hash(t) for t in held], pa.int64()), pa.array(list(held.values()), pa.int64())], ["term", "df"])
        held.clear()
        return batch

    for batch in batches:
        for text in pieces(batch.column(0)):
            if text:
                terms = {w.strip(_EDGE) for w in set(text.lower().split())}
                held.update(terms)
                held.update(set(chain.from_iterable(map(classes, filter(long_enough, terms)))))
            if len(held) > HELD:
                yield out()
    yield out()


def document_frequencies(docs: DataFrame) -> DataFrame:
    """(term, df) of all terms and classes over all texts; each worker sums what it reads before the shuffle."""
    return docs.select("text").mapInArrow(_frequencies, "term long, df long").groupBy("term").agg(F.sum("df").alias("df"))


def found_in(docs: DataFrame, *carried: str) -> DataFrame:
    """Base spans, entities and the terms of their texts, staged: __row, the carried columns and the fields of detect()."""
    return stage(docs.select(row_number_once().alias("__row"), *carried, detect("text").alias("m")).select("__row", *carried, "m.*"), "found")


def split_join(many: DataFrame, few: DataFrame, keys: list[str], weight: str) -> DataFrame:
    """The inner join of rows with one row per key. `weight` of few is at least the number of a key's rows in
    many: keys over 1 / HOT of all weight, fewer than HOT, are joined by broadcast, so no task gets a hot key."""
    hot = F.col(weight) * HOT > F.lit(few.agg(F.sum(weight)).first()[0] or 0)
    cold = many.join(F.broadcast(few.where(hot).select(*keys)), keys, "left_anti")
    return many.join(F.broadcast(few.where(hot)), keys).unionByName(cold.join(few.where(~hot), keys))


def _ic(rows: Column) -> Column:
    return F.log(rows / F.col("df_entity"))


def disclosing(found: DataFrame, docs: DataFrame) -> DataFrame:
    """(__row, term, share, cover): terms of each text that give away an entity in it, past GENERALISE.

    share is the largest over the text's entities; cover is the index in COVERS of what the term becomes.
    As n is at most df_entity, a share of GENERALISE needs df_term <= df_entity^GENERALISE N^(1 - GENERALISE);
    terms past that bound are left out before they are paired with entities, which changes no verdict. A
    class is judged as if it were in every text of the entity, which overstates what it discloses.
    """
    held = found.where(F.size("entities") > 0)
    mentions = held.select("__row", F.explode("entities").alias("entity"))
    rows = F.lit(float(found.count()))
    limit = F.pow("df_entity", F.lit(GENERALISE)) * F.pow(rows, F.lit(1 - GENERALISE)) * (1 + 1e-9)
    holders = stage(mentions.groupBy("entity").agg(F.count("*").alias("df_entity")).where(F.col("df_entity") < rows).withColumn("limit", limit), "holders")
    entity = stage(split_join(mentions, holders, ["entity"], "df_entity"), "entities")
    most = entity.groupBy("__row").agg(F.max("limit").alias("most"))
    counted = stage(document_frequencies(docs), "frequencies")
    rare = counted.where(F.col("df") <= F.lit(entity.agg(F.max("limit")).first()[0] or 0.0))
    near = split_join(held.select("__row", F.explode("terms").alias("x")).select("__row", "x.term", "x.head"), rare, ["term"], "df")
    term = near.join(most, "__row").where("df <= most")
    pair = stage(term.join(entity, "__row").where("df <= limit").select("__row", "entity", "term", "head", "df", "df_entity"), "pairs")
    both = pair.groupBy("entity", "term", "head", "df", "df_entity").agg(F.count("*").alias("n"))
    share = F.log(rows * F.col("n") / (F.col("df_entity") * F.col("df"))) / _ic(rows)
    told = stage(both.withColumn("share", share).where(F.col("share") >= GENERALISE), "told")
    named = told.withColumn("class", F.explode(class_names(F.col("head")))).withColumn("key", F.xxhash64("class"))
    sizes = counted.select(F.col("term").alias("key"), F.col("df").alias("df_class")).join(stage(named.select("key").distinct(), "classes"), "key", "left_semi")
    # a class of many told terms is one key; the classes that terms fall into are counted, not the terms
    wide = stage(named.groupBy("key").agg(F.count("*").alias("uses")).join(sizes, "key"), "class-sizes")
    judged = split_join(named.select("key", "class", "entity", "term", "df_entity"), wide, ["key"], "uses")
    hides = F.log(rows / F.col("df_class")) / _ic(rows) < GENERALISE
    cover = judged.where(hides).groupBy("entity", "term").agg(F.min(F.ascii(F.substring("class", 1, 1))).alias("cover"))
    last = F.lit(len(COVERS) - 1)
    verdict = told.join(cover, ["entity", "term"], "left").select("entity", "term", "share", "n", F.when(F.col("share") >= REMOVE, last).otherwise(F.coalesce("cover", last)).alias("cover"))
    return split_join(pair.select("__row", "entity", "term"), verdict, ["entity", "term"], "n").groupBy("__row", "term").agg(F.max("share").alias("share"), F.max("cover").alias("cover"))


def class_names(head: Column) -> Column:
    """As classes(), from a term's first three characters."""
    first = F.substring(head, 1, 1)
    return F.array(F.concat(F.lit("\0"), head), F.concat(F.lit("\1"), first), F.concat(F.lit("\2"), F.when(first.between("0", "9"), F.lit("0")).otherwise(F.lit("a"))))


def _listed(found: DataFrame, docs: DataFrame) -> DataFrame:
    """(__row, t): the method's spans of each text as (kind:start:end, ...) in order."""
    terms = found.where(F.size("entities") > 0).select("__row", F.explode("terms").alias("x")).select("__row", "x.*")
    marked = terms.join(disclosing(found, docs), ["__row", "term"]).select("__row", F.explode(F.arrays_zip("starts", "ends")).alias("p"), "cover")
    kind = F.get(F.array(*map(F.lit, COVERS)), F.col("cover"))
    shown = F.struct("cover", F.col("p.starts").alias("a"), F.concat_ws(":", kind, "p.starts", "p.ends").alias("s"))
    return marked.groupBy("__row").agg(F.array_sort(F.collect_list(shown)).alias("t"))


def _all_spans() -> Column:
    return F.concat_ws(",", F.when(F.col("base") != "", F.col("base")), F.transform("t", lambda x: x["s"]))


def spans(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, and n_term.

    spans lists kind:start:end by kind (email, ip, card, phone, then stem, initial and class for terms to
    generalise and gone for those to remove), then by start. Null and empty texts have none; an entity in
    every text reveals nothing; an entity of one text has terms like any other; repeated rows count as
    texts of their own. Other columns are ignored; whole texts are read.
    """
    found = found_in(docs, "doc_id")
    joined = found.join(_listed(found, docs), "__row", "left")
    return joined.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", _all_spans().alias("spans"), F.coalesce(F.size("t"), F.lit(0)).cast("long").alias("n_term"))


def cover_of(term: str, kind: str) -> str:
    """What stands for a term, or an entity's kind, in a sanitised text."""
    if kind == "stem":
        return term[:3] + "*"
    if kind == "initial":
        return term[:1] + "*"
    if kind == "class":
        return "[NUMBER]" if "0" <= term[:1] <= "9" else "[WORD]"
    return "" if kind == "gone" else f"[{kind.upper()}]"


def redact(text: str | None, listed: str) -> str:
    """The sanitised text: each span replaced by its cover, or for personal data its kind; overlapping spans merge."""
    text, out, at = text or "", [], 0
    for a, b, kind in sorted((int(a), int(b), k) for k, a, b in (s.split(":") for s in listed.split(",") if s)):
        if a >= at:
            out += [text[at:a], cover_of(text[a:b], kind)]
        at = max(at, b)
    return "".join(out) + text[at:]


@F.arrow_udf(T.StringType())
def redacted(text: pa.Array, listed: pa.Array) -> pa.Array:
    return pa.array([redact(t, s or "") for t, s in zip(pieces(text), listed.to_pylist())], pa.string())


def sanitise(docs: DataFrame) -> DataFrame:
    """All rows and columns of docs, with the sanitised text.

    A row number staged with the row carries its spans back to its own text, so rows of one id, rows
    without an id and repeated rows are each sanitised by what they hold; a null text comes out empty.
    Rows without personal data aren't shuffled.
    """
    whole = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__sq_doc"), "text")
    found = found_in(whole, "__sq_doc", "text")
    safe, open_ = found.where(F.size("entities") == 0), found.where(F.size("entities") > 0)
    joined = open_.join(_listed(found, found.select("text")), "__row", "left").select("__sq_doc", redacted("text", _all_spans()).alias("__sq_text"))
    both = joined.unionByName(safe.select("__sq_doc", F.coalesce("text", F.lit("")).alias("__sq_text")))
    return both.select(*[F.col("__sq_text").alias(c) if c.lower() == "text" else F.col(f"__sq_doc.`{c}`").alias(c) for c in docs.columns])
