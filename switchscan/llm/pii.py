"""Personal data: base patterns, and terms that disclose them.

Base spans are e-mail addresses, IPv4 addresses, card numbers and phone
numbers. Each distinct value is a protected entity. A term t occurs with entity e
in each document that holds e and has t outside its base spans, at any distance:

    PMI(t, e) = log2(N * docs(t with e) / (docs(t) * docs(e))),   IC(e) = log2(N / docs(e))

A term whose PMI reaches ``DISCLOSURE`` of IC(e) tells the reader almost as much
as the entity itself; with support in ``SUPPORT`` different texts it becomes a
span too, wherever it stands in a document that holds e. Base spans always stay.
The cleaned text replaces base spans by their kind, generalises terms with digits
to their shape and removes the others.

Only DataFrame functions are used. Patterns are possessive forms of the plain
ones, with the same leftmost matches but no backtracking, so long runs stay
linear. Copies of a text are read once, with their number. Pairs are made only of
entities with enough support and of terms rare enough to reach the threshold,
and are counted before they are shuffled.

Defined results: null text is empty and has no spans; repeated rows each get a
row (copies of one text count once as support); a null id is kept; an empty
table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from switchscan.llm.storage import absent, materialize

KINDS = ("email", "ip", "card", "phone", "term")
SUPPORT = 3
DISCLOSURE = 0.75
#: At the end of the last match or where no earlier character could begin a match.
_E, _D = "[A-Za-z0-9._%+-]", "[0-9]"
PATTERNS = {
    "email": f"(?:\\G|(?<!{_E})){_E}++@[A-Za-z0-9-]++(?:\\.[A-Za-z0-9-]++)++",
    "ip": f"(?:\\G|(?<!{_D})){_D}++(?:\\.{_D}++){{3}}",
    "card": "[0-9](?:[\\x20-]?+[0-9])++",
    "phone": "\\+[0-9][\\x20().0-9-]+(?<=[0-9])",
}
TERM, NO_TERM = "[\\p{L}\\p{N}]++", "[^\\p{L}\\p{N}]+"
#: Marks matches while a text is cut: a private character.
MARK = "\ue000"
#: Stands for each character of a base span where terms are read; a letter, so a term that reaches into a span is not taken for a shorter one.
MASK = "\u3164"
IP = "^0*(?:[0-9]|[1-9][0-9]|1[0-9][0-9]|2[0-4][0-9]|25[0-5])(?:\\.0*(?:[0-9]|[1-9][0-9]|1[0-9][0-9]|2[0-4][0-9]|25[0-5])){3}$"


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Whether the digits pass the card checksum."""
    n = F.length(digits)

    def add(total: Column, i: Column) -> Column:
        x = F.substring(digits, i, F.lit(1)).cast("int") * F.when((n - i) % 2 == 1, 2).otherwise(1)
        return total + F.when(x > 9, x - 9).otherwise(x)

    return F.aggregate(F.sequence(F.lit(1), n), F.lit(0), add) % 10 == 0


def _cut(text: Column, pattern: str) -> Column:
    """What lies before, in and between the matches in turn: gap, match, gap, match, ..., gap.

    One pass marks the matches with a character that the text does not have, one
    cuts there. A text that has the mark already is read match by match.
    """
    marked = F.split(F.regexp_replace(text, f"({pattern})", f"{MARK}$1{MARK}"), MARK, -1)
    gaps, found = F.split(text, pattern, -1), F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    single = F.flatten(F.transform(gaps, lambda g, i: F.array(g, F.get(found, i))))
    return F.when(F.contains(text, F.lit(MARK)), single).otherwise(marked)


def _placed(pieces: Column) -> Column:
    """Array of (i, length of the text before it since the last match, match) of what ``_cut`` gives."""
    n = F.floor(F.size(pieces) / 2).cast("int")
    one = lambda i: F.struct(i.alias("i"), F.char_length(F.get(pieces, 2 * i)).alias("gap"), F.get(pieces, 2 * i + 1).alias("value"))
    every = F.transform(F.sequence(F.lit(0), n), one)
    return F.filter(every, lambda x: (x["i"] < n) & x["value"].isNotNull())


def _matches(text: Column, pattern: str, kind: int) -> Column:
    """Array of (kind, i, length of the text before it since the last match, match)."""
    return F.get(F.transform(F.array(_cut(text, pattern)), lambda p: F.transform(_placed(p), lambda x: F.struct(F.lit(kind).alias("kind"), x["i"].alias("i"), x["gap"].alias("gap"), x["value"].alias("value")))), F.lit(0))


def base_spans(docs: DataFrame, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame]:
    """Rows (rid, doc_id, text_hash, text_hash2, t: the text if a pattern was found), and base spans (rid, kind, start, end, value)."""
    text = F.coalesce(F.col("t"), F.lit(""))
    none = F.array().cast("array<struct<kind:int,i:int,gap:int,value:string>>")
    # each test is implied by any match of its kind
    tests = {"email": F.contains(text, F.lit("@")), "ip": text.rlike("[0-9]\\.[0-9]"), "card": text.rlike("[0-9](?:[\\x20-]?[0-9]){13}"), "phone": F.contains(text, F.lit("+"))}
    arrays = [F.when(tests[k], _matches(text, PATTERNS[k], n)).otherwise(none) for n, k in enumerate(KINDS[:4])]
    read = docs.select(F.monotonically_increasing_id().alias("rid"), F.col(id_col).alias("doc_id"), F.col(text_col).alias("t"))
    read = read.select("rid", "doc_id", F.xxhash64("t").alias("text_hash"), F.xxhash64(F.lit(7), "t").alias("text_hash2"), F.concat(*arrays).alias("found"), "t")
    found = materialize(read.withColumn("t", F.when(F.size("found") > 0, F.col("t"))), "pii-found")
    rows = found.where(F.size("found") > 0).select("rid", F.inline("found"))
    upto = F.sum(F.col("gap") + F.char_length("value")).over(W.partitionBy("rid", "kind").orderBy("i"))
    rows = rows.withColumn("end", upto.cast("long")).withColumn("start", F.col("end") - F.char_length("value"))
    digits = _digits(F.col("value"))
    n = F.length(digits)
    good = (F.col("kind") == 0) | ((F.col("kind") == 1) & F.col("value").rlike(IP)) | ((F.col("kind") == 2) & n.between(14, 19) & luhn(digits)) | ((F.col("kind") == 3) & n.between(10, 15))
    spans = rows.where(good).withColumn("value", F.when(F.col("kind") >= 2, digits).otherwise(F.lower("value")))
    return found.drop("found"), materialize(spans.select("rid", "kind", "start", "end", "value"), "pii-spans")


def _masked(text: Column, spans: Column) -> Column:
    """The text with each character of its sorted ``spans`` (structs of start, end) masked, at the same length."""
    done = F.struct(F.lit(0).cast("long").alias("at"), F.lit("").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        between = F.when(x["start"] > acc["at"], F.substring(text, (acc["at"] + 1).cast("int"), (x["start"] - acc["at"]).cast("int"))).otherwise(F.lit(""))
        mask = F.repeat(F.lit(MASK), F.greatest(x["end"] - F.greatest(x["start"], acc["at"]), F.lit(0)).cast("int"))
        return F.struct(F.greatest(acc["at"], x["end"]).alias("at"), F.concat(acc["out"], between, mask).alias("out"))

    last = F.aggregate(spans, done, step)
    return F.concat(last["out"], F.substring(text, (last["at"] + 1).cast("int"), F.char_length(text)))


def _vocabulary(text: Column) -> Column:
    """The distinct terms, in lower case."""
    terms = F.array_remove(F.array_distinct(F.split(text, NO_TERM)), "")
    return F.array_distinct(F.transform(terms, lambda m: F.lower(m)))


def disclosing_terms(docs: DataFrame, every: DataFrame, spans: DataFrame, n_docs: int, text_col: str) -> DataFrame:
    """Spans (rid, start, end) of terms that disclose a protected entity of their document."""
    within = F.sort_array(F.collect_list(F.struct("start", "end"))).alias("within")
    holding = materialize(every.join(spans.groupBy("rid").agg(within), "rid").select("rid", "text_hash", "text_hash2", "t", "within"), "pii-holding")
    texts = materialize(holding.groupBy("text_hash", "text_hash2").agg(F.min("rid").alias("tid"), F.count("*").alias("copies")), "pii-texts")
    held = spans.select(F.col("rid").alias("tid"), "kind", "value").distinct().join(texts.select("tid", "copies"), "tid")
    entities = held.groupBy("kind", "value").agg(F.sum("copies").alias("entity_docs"), F.count("*").alias("texts")).where((F.col("texts") >= SUPPORT) & (F.col("entity_docs") < n_docs))
    entities = materialize(entities.select(F.monotonically_increasing_id().alias("entity"), "kind", "value", "entity_docs"), "pii-entities")
    held = materialize(held.join(entities, ["kind", "value"]).select("tid", "copies", "entity", "entity_docs"), "pii-held")

    # PMI is most where every document of the entity has the term, which bounds the documents that a telling term can be in
    least = lambda both, entity: both * F.pow(F.lit(float(n_docs)) / entity, 1 - DISCLOSURE) * (1 + 1e-9)
    largest = entities.agg(F.max("entity_docs")).first()[0] or 0
    counts = docs.select(F.explode(_vocabulary(F.col(text_col))).alias("term")).groupBy("term").agg(F.count("*").alias("term_docs"))
    counts = materialize(counts.where((F.col("term_docs") >= SUPPORT) & (F.col("term_docs") <= least(F.lit(largest), F.lit(float(max(largest, 1)))))), "pii-counts")

    read = holding.join(held.select("tid").distinct(), F.col("rid") == F.col("tid"), "left_semi").select(F.col("rid").alias("tid"), _masked(F.col("t"), F.col("within")).alias("masked"))
    read = materialize(read, "pii-masked")
    own = read.select("tid", F.explode(_vocabulary(F.col("masked"))).alias("term")).where(~F.contains("term", F.lit(MASK)))
    pairs = own.join(counts, "term").join(held, "tid").where(F.col("term_docs") <= least(F.col("entity_docs"), F.col("entity_docs")))
    pairs = pairs.groupBy("entity", "term", "entity_docs", "term_docs").agg(F.sum("copies").alias("both"), F.count("*").alias("texts")).where(F.col("texts") >= SUPPORT)
    pmi = F.log2(n_docs * F.col("both") / (F.col("term_docs") * F.col("entity_docs")))
    telling = materialize(pairs.where(pmi >= DISCLOSURE * F.log2(n_docs / F.col("entity_docs"))).select("entity", "term"), "pii-telling")

    told = held.join(telling, "entity").select("tid", "term").distinct()
    told = materialize(told, "pii-told")
    rows = read.join(told.select("tid").distinct(), "tid", "left_semi").select("tid", _cut(F.col("masked"), TERM).alias("pieces"))
    rows = rows.select("tid", F.inline(_placed(F.col("pieces")))).withColumnRenamed("value", "term")
    stop = F.sum(F.col("gap") + F.char_length("term")).over(W.partitionBy("tid").orderBy("i")).cast("long")
    rows = rows.select("tid", stop.alias("end"), F.char_length("term").alias("n"), F.lower("term").alias("term"))
    shown = rows.join(told, ["tid", "term"], "left_semi").select("tid", (F.col("end") - F.col("n")).alias("start"), "end")
    copies = holding.select("rid", "text_hash", "text_hash2").join(texts.drop("copies"), ["text_hash", "text_hash2"]).select("rid", "tid")
    return shown.join(copies, "tid").select("rid", "start", "end")


def find_personal_data(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row a document: doc_id, n_email, n_ip, n_card, n_phone, n_term, base_sha256, spans, found (array of start, kind, end), text_hash."""
    every, spans = base_spans(docs, id_col, text_col)
    n_docs = every.count()
    terms = disclosing_terms(docs, every, spans, n_docs, text_col)
    union = spans.select("rid", "kind", "start", "end").unionByName(terms.select("rid", F.lit(4).alias("kind"), "start", "end"))
    grouped = union.groupBy("rid").agg(F.sort_array(F.collect_list(F.struct("start", "kind", "end"))).alias("found"))
    out = every.drop("t").join(grouped, "rid", "left").withColumn("found", F.coalesce("found", F.array().cast("array<struct<start:bigint,kind:int,end:bigint>>")))
    names = F.array(*[F.lit(k) for k in KINDS])
    said = lambda a: F.array_join(F.transform(a, lambda x: F.concat_ws(":", F.get(names, x["kind"]), x["start"].cast("string"), x["end"].cast("string"))), ",")
    base = F.filter("found", lambda x: x["kind"] < 4)
    count = lambda k: F.size(F.filter("found", lambda x: x["kind"] == k)).cast("long")
    return out.select("doc_id", *[count(i).alias(f"n_{k}") for i, k in enumerate(KINDS)], F.sha2(said(base), 256).alias("base_sha256"), said(F.col("found")).alias("spans"), "found", "text_hash")


def clean(text: Column, found: Column) -> Column:
    """The text with its spans replaced; of overlapping spans the first counts, its tail included."""
    kinds = F.array(*[F.lit(f"[{k.upper()}]") for k in KINDS])
    done = F.struct(F.lit(0).cast("long").alias("at"), F.lit("").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        between = F.when(x["start"] > acc["at"], F.substring(text, (acc["at"] + 1).cast("int"), (x["start"] - acc["at"]).cast("int"))).otherwise(F.lit(""))
        term = F.substring(text, (x["start"] + 1).cast("int"), (x["end"] - x["start"]).cast("int"))
        shape = F.when(term.rlike("[0-9]"), F.regexp_replace(term, "[0-9]", "#")).otherwise(F.lit(""))
        mark = F.when(x["start"] < acc["at"], F.lit("")).otherwise(F.when(x["kind"] == 4, shape).otherwise(F.get(kinds, x["kind"])))
        return F.struct(F.greatest(acc["at"], x["end"]).alias("at"), F.concat(acc["out"], between, mark).alias("out"))

    last = F.aggregate(found, done, step)
    return F.concat(last["out"], F.substring(text, (last["at"] + 1).cast("int"), F.char_length(text)))


def sanitise(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with ``text_col`` cleaned; null stays null."""
    i, h, spans = (absent(docs, name) for name in ("span_id", "span_hash", "spans"))
    found = find_personal_data(docs, id_col=id_col, text_col=text_col).where(F.size("found") > 0)
    found = found.select(F.col("doc_id").alias(i), F.col("text_hash").alias(h), F.col("found").alias(spans)).dropDuplicates([i, h])
    joined = docs.join(found, F.col(id_col).eqNullSafe(F.col(i)) & (F.xxhash64(F.col(text_col)) == F.col(h)), "left")
    return joined.withColumn(text_col, F.when(F.col(spans).isNull(), F.col(text_col)).otherwise(clean(F.col(text_col), F.col(spans)))).select(*[f"`{c}`" for c in docs.columns])
