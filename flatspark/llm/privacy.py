"""Personal data by patterns, and terms that disclose it by co-occurrence, as DataFrame operations only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from flatspark.llm.common import materialise

KINDS = ("email", "ip", "card", "phone", "term")
#: Fixed patterns. Possessive quantifiers where what follows can't be part of the run, so that no
#: match backtracks or recurses; a match starts where its run starts or the last match ended.
PATTERNS = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:(?<![0-9])|\G)[0-9]++(?:\.[0-9]++){3}",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
TERM = r"\p{L}[\p{L}\p{N}]{3,}"
#: Every match of a valid kind contains one of these; texts without them need no second look.
MAYBE = r"@[A-Za-z0-9-]|[0-9]\.[0-9]+\.[0-9]+\.[0-9]|\+[0-9]|[0-9](?:[\x20-]?[0-9]){13}"
#: What a text must contain for a pattern to be tried.
NEEDS = {"email": "@", "ip": ".", "phone": "+"}
#: Lengths are prefix-summed in blocks, so that a text with very many matches isn't quadratic.
BLOCK = 64
#: Code points on either side of an entity that count as its context.
CONTEXT = 80


def _with_places(df: DataFrame, text: str, patterns: dict[str, str]) -> DataFrame:
    """Adds, for each name of patterns, an array of (start, end, match): all leftmost
    non-overlapping matches in column `text`, in code points, end exclusive.

    SQL gives matches without places; the pieces between them, from a split by the same pattern,
    alternate with them, and summed lengths give the places.
    """
    t = F.col(text)
    cols = {}
    for k, p in patterns.items():
        m = F.regexp_extract_all(t, F.lit(p), F.lit(0))
        cols[f"__m_{k}"] = F.when(F.contains(t, F.lit(NEEDS[k])), m).otherwise(F.array().cast("array<string>")) if k in NEEDS else m
    df = df.select("*", *[c.alias(n) for n, c in cols.items()])
    df = df.select("*", *[F.when(F.size(f"__m_{k}") > 0, F.split(t, p, -1)).alias(f"__s_{k}") for k, p in patterns.items()])
    def steps(k: str) -> Column:
        return F.transform(f"__m_{k}", lambda m, i: F.length(F.get(F.col(f"__s_{k}"), i)) + F.length(m))

    df = df.select("*", *[steps(k).alias(f"__d_{k}") for k in patterns])

    def block_sums(d: Column) -> Column:
        total = lambda b: F.aggregate(F.slice(d, b * BLOCK + 1, F.lit(BLOCK)), F.lit(0), lambda s, x: s + x)
        return F.aggregate(F.sequence(F.lit(0), F.floor(F.size(d) / BLOCK).cast("int")), F.array(F.lit(0)), lambda a, b: F.concat(a, F.array(F.element_at(a, -1) + total(b))))

    df = df.select("*", *[F.when(F.size(f"__d_{k}") > 0, block_sums(F.col(f"__d_{k}"))).alias(f"__b_{k}") for k in patterns])

    def spans(k: str) -> Column:
        d, b, s = F.col(f"__d_{k}"), F.col(f"__b_{k}"), F.col(f"__s_{k}")

        def place(m: Column, i: Column) -> Column:
            block = F.floor(i / BLOCK).cast("int")
            before = F.get(b, block) + F.aggregate(F.slice(d, block * BLOCK + 1, i % BLOCK), F.lit(0), lambda a, x: a + x)
            start = before + F.length(F.get(s, i))
            return F.struct(start.alias("start"), (start + F.length(m)).alias("end"), m.alias("match"))

        return F.transform(f"__m_{k}", place)

    out = df.select("*", *[spans(k).alias(k) for k in patterns])
    return out.drop(*[f"__{x}_{k}" for x in "msdb" for k in patterns])


def _valid(kind: str, m: Column) -> Column:
    if kind == "ip":
        part = lambda p: F.ltrim(p, F.lit("0"))
        return F.forall(F.split(m, r"\."), lambda p: (F.length(part(p)) < 3) | ((F.length(part(p)) == 3) & (part(p) <= "255")))
    if kind == "card":
        digits = F.reverse(F.translate(m, " -", ""))
        digit = lambda i: F.substring(digits, i + 1, F.lit(1)).cast("int")
        twice = lambda i: F.when(i % 2 == 1, 2 * digit(i) - F.when(digit(i) > 4, 9).otherwise(0)).otherwise(digit(i))
        luhn = F.aggregate(F.sequence(F.lit(0), F.length(digits) - 1), F.lit(0), lambda s, i: s + twice(i)) % 10 == 0
        return F.when(F.length(digits).between(14, 19), luhn).otherwise(False)
    if kind == "phone":
        return F.length(F.translate(m, "+ ().-", "")).between(10, 15)
    return F.lit(True)


def base_spans(docs: DataFrame, keep: list[Column], text_col: str = "text") -> DataFrame:
    """Columns `keep`, __t (the text, null as empty) and base: the valid matches as an array of
    (start, kind, end, match), sorted by start, then kind as listed."""
    df = docs.select(*keep, F.coalesce(F.col(text_col), F.lit("")).alias("__t"))
    df = _with_places(df, "__t", PATTERNS)

    def valid(n: int, k: str) -> Column:
        named = lambda x: F.struct(x["start"].alias("start"), F.lit(n).alias("kind"), x["end"].alias("end"), x["match"].alias("match"))
        return F.transform(F.filter(k, lambda x: _valid(k, x["match"])), named)

    return df.select("*", F.array_sort(F.concat(*[valid(n, k) for n, k in enumerate(PATTERNS)])).alias("base")).drop(*PATTERNS)


def joined(spans: Column) -> Column:
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.get(names, x["kind"]), x["start"].cast("string"), x["end"].cast("string"))), ",")


def text_key(text: Column) -> Column:
    """128 bits that stand for a text: what is found in it depends on nothing else."""
    return F.unhex(F.md5(F.coalesce(text, F.lit("")).cast("binary")))


def _located(docs: DataFrame, text_col: str, keep: list[Column]) -> DataFrame:
    """Columns `keep`, row (the text's key), base, and terms: of texts that hold an entity all terms, as an
    array of (start, end, match)."""
    found = base_spans(docs, [*keep, text_key(F.col(text_col)).alias("row")], text_col)
    found = found.withColumn("__e", F.when(F.size("base") > 0, F.col("__t")))
    return _with_places(found, "__e", {"terms": TERM}).drop("__t", "__e")


def _holders(found: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Of the different texts that hold an entity (copies are counted, and looked at once): entities
    (row, m, entity, start, end) and terms (row, start, end, term); m: documents with this text. An
    entity is a kind and a value, case folded."""
    texts = found.where(F.size("base") > 0).groupBy("row").agg(F.count(F.lit(1)).alias("m"), F.first("base").alias("base"), F.first("terms").alias("terms"))
    texts = materialise(texts, "holders")
    e = texts.select("row", "m", F.explode("base").alias("b"))
    e = e.select("row", "m", F.xxhash64("b.kind", F.lower("b.match")).alias("entity"), F.col("b.start").alias("start"), F.col("b.end").alias("end"))
    t = texts.select("row", F.explode("terms").alias("x")).select("row", "x.start", "x.end", F.lower("x.match").alias("term"))
    return e, t


def _beside(entities: DataFrame, terms: DataFrame) -> DataFrame:
    """(row, start, end, term, taken, near): the terms that overlap an entity (taken) or lie within CONTEXT
    code points of some, and of which. They meet by stretches of the text, not each with each."""
    reach = F.sequence(F.floor(F.greatest(F.lit(0), F.col("start") - CONTEXT) / CONTEXT), F.floor((F.col("end") + CONTEXT) / CONTEXT))
    e = entities.select("row", "m", "entity", F.col("start").alias("a"), F.col("end").alias("b"), F.explode(reach).alias("at"))
    # a long term may begin before an entity's first stretch and still overlap it
    covers = F.sequence(F.floor(F.col("start") / CONTEXT), F.floor((F.col("end") - 1) / CONTEXT))
    t = terms.select("*", F.explode(covers).alias("at"))
    over = (F.col("start") < F.col("b")) & (F.col("a") < F.col("end"))
    inside = (F.col("start") >= F.col("a") - CONTEXT) & (F.col("end") <= F.col("b") + CONTEXT)
    both = t.join(e, ["row", "at"]).where(over | inside)
    return both.groupBy("row", "m", "start", "end", "term").agg(F.max(over).alias("taken"), F.collect_set("entity").alias("near"))


def disclosing_terms(docs: DataFrame, entities: DataFrame, terms: DataFrame, beside: DataFrame, n: int, threshold: float, support: int, text_col: str = "text") -> DataFrame:
    """(entity, term) pairs for which the term discloses the entity.

    With n documents, n(e) those with the entity, n(t) those with the term and n(e,t) those with both,
    the share of the entity's information that the term gives away is
    PMI(e;t) / IC(e) = log(n n(e,t) / n(e) n(t)) / log(n / n(e)). It is 1 for a term that occurs with the
    entity only. What counts as with: anywhere in the text if that happens in `support` different
    texts; else beside the entity, as one text alone tells nothing about what stands far apart in it.
    """
    if n < 2:
        return entities.join(terms, "row").where("false").select("entity", "term")
    held = entities.select("row", "m", "entity").distinct()
    n_e = materialise(held.groupBy("entity").agg(F.sum("m").alias("n_e"), F.count(F.lit(1)).alias("texts")), "entities")
    in_text = terms.select("row", "term").distinct()
    words = F.array_distinct(F.transform(F.regexp_extract_all(F.col(text_col), F.lit(TERM), F.lit(0)), F.lower))
    # counted before they are joined: a word of every document is one row of each task
    n_t = docs.where(F.col(text_col).isNotNull()).select(F.explode_outer(words).alias("term")).where("term IS NOT NULL").groupBy("term").agg(F.count(F.lit(1)).alias("n_t"))
    n_t = materialise(n_t.join(in_text.select("term").distinct(), "term"), "terms")  # inner: Spark moves a semi join below the count

    near = beside.where("not taken").select("row", "m", "term", F.explode("near").alias("entity")).distinct()
    near = near.groupBy("entity", "term").agg(F.sum("m").alias("n_et")).join(n_e, "entity").join(n_t, "term")

    # of entities in several texts; a term in too many documents can't disclose, however often both meet
    often = held.join(n_e.where(F.col("texts") >= support), "entity")
    rare = in_text.join(n_t.where(F.col("n_t") >= support), "term")
    limit = F.greatest(F.col("n_e").cast("double"), F.pow(F.lit(float(n)), F.lit(1 - threshold)) * F.pow(F.col("n_e"), F.lit(threshold)) * (1 + 1e-9))
    far = often.join(rare, "row").where(F.col("n_t") <= limit)
    far = far.groupBy("entity", "term", "n_e", "n_t").agg(F.sum("m").alias("n_et"), F.count(F.lit(1)).alias("both")).where(F.col("both") >= support)

    pairs = near.select("entity", "term", "n_e", "n_t", "n_et").unionAll(far.select("entity", "term", "n_e", "n_t", "n_et"))
    pmi = F.log(F.lit(float(n)) * F.col("n_et") / (F.col("n_e") * F.col("n_t")))
    return pairs.where((F.col("n_e") < n) & (pmi >= threshold * F.log(n / F.col("n_e")) - 1e-9)).select("entity", "term").distinct()


def _term_spans(docs: DataFrame, found: DataFrame, threshold: float, support: int, text_col: str) -> DataFrame:
    """(row, start, end): in every text that holds an entity all occurrences of the terms that disclose
    it, but for those that overlap an entity."""
    entities, terms = _holders(found)
    beside = materialise(_beside(entities, terms), "beside")
    pairs = materialise(disclosing_terms(docs, entities, terms, beside, found.count(), threshold, support, text_col), "pairs")
    named = entities.select("row", "entity").distinct().join(pairs, "entity").select("row", "term").distinct()
    taken = beside.where("taken").select("row", "start", "end")
    return terms.join(named, ["row", "term"], "left_semi").join(taken, ["row", "start", "end"], "left_anti").select("row", "start", "end")


def find_personal(docs: DataFrame, threshold: float = 0.8, support: int = 3, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """One row per row of docs: doc_id, row (a key of the text), base (start, kind, end, match) and
    spans (start, kind, end), which adds the disclosing terms, sorted by start, then kind as listed.

    Null text counts as empty; equal texts have equal spans, whatever their ids, null ones too. Counts
    are over all documents and whole texts; different texts are counted for `support`, so that copies
    of a text don't make its words look like disclosures. A text takes time in proportion to its length
    and matches. Other columns of docs are not looked at, so that their names don't matter; an empty
    table gives none.
    """
    found = materialise(_located(docs, text_col, [F.col(id_col).alias("doc_id")]), "personal")
    spans = _term_spans(docs, found, threshold, support, text_col)
    per_text = materialise(spans.groupBy("row").agg(F.collect_set(F.struct("start", F.lit(4).alias("kind"), "end")).alias("more")), "spans")
    out = found.join(per_text, "row", "left")
    plain = F.transform("base", lambda b: F.struct(b["start"].alias("start"), b["kind"].alias("kind"), b["end"].alias("end")))
    spans = F.when(F.col("more").isNull(), plain).otherwise(F.array_sort(F.concat(plain, F.coalesce("more", F.array().cast("array<struct<start:int,kind:int,end:int>>")))))
    return out.select("doc_id", "row", "base", spans.alias("spans"))


#: Code points of the pieces in which a text is cut for redaction, so that no span is counted out from the start.
PIECE = 1024


def redacted(text: Column, spans: Column) -> Column:
    """The text with each of the spans, sorted and apart, replaced by its kind: in one pass."""
    tags = F.array(*[F.lit(f"<{k.upper()}>") for k in KINDS])
    cut = F.array(F.struct(F.regexp_extract_all(text, F.lit(f"(?s).{{1,{PIECE}}}"), F.lit(0)).alias("p"), spans.alias("m")))

    def between(p: Column, a: Column, b: Column) -> Column:
        i, j = F.floor(a / PIECE).cast("int"), F.floor(b / PIECE).cast("int")
        one = F.substring(F.get(p, i), a % PIECE + 1, b - a)
        last = F.coalesce(F.substring(F.get(p, j), F.lit(1), b % PIECE), F.lit(""))
        several = F.concat(F.substring(F.get(p, i), a % PIECE + 1, F.lit(PIECE)), F.array_join(F.slice(p, i + 2, j - i - 1), ""), last)
        return F.when(a >= b, F.lit("")).when(i == j, one).otherwise(several)

    def rebuild(x: Column) -> Column:
        p, m = x["p"], x["m"]
        begin = lambda i: F.coalesce(F.get(m, i - 1)["end"], F.lit(0))
        parts = F.transform(m, lambda s, i: F.concat(between(p, begin(i), s["start"]), F.get(tags, s["kind"])))
        size = (F.size(p) - 1) * PIECE + F.length(F.element_at(p, -1))
        return F.concat(F.array_join(parts, ""), between(p, F.element_at(m, -1)["end"], size))

    return F.when(F.size(spans) > 0, F.get(F.transform(cut, rebuild), 0)).otherwise(text)


def _apart(spans: DataFrame) -> DataFrame:
    """(row, spans) from rows (row, start, kind, end): overlapping ones are one, named by the first."""
    order = W.partitionBy("row").orderBy("start", "kind", "end")
    before = F.max("end").over(order.rowsBetween(W.unboundedPreceding, -1))
    new = spans.withColumn("new", F.when(F.col("start") < before, 0).otherwise(1))
    numbered = new.withColumn("g", F.sum("new").over(order.rowsBetween(W.unboundedPreceding, 0)))
    first = F.min(F.struct("start", "kind", "end")).alias("f")
    one = numbered.groupBy("row", "g").agg(first, F.max("end").alias("end"))
    whole = F.struct(F.col("f.start").alias("start"), F.col("f.kind").alias("kind"), F.col("end"))
    return one.groupBy("row").agg(F.array_sort(F.collect_list(whole)).alias("spans"))


def sanitise(docs: DataFrame, threshold: float = 0.8, support: int = 3, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """docs with the same columns, whatever their names, and rows; entities and disclosing terms in the
    text are generalised to their kind. A null text stays null; equal texts stay equal."""
    found = materialise(_located(docs, text_col, []), "personal")
    terms = _term_spans(docs, found, threshold, support, text_col).select("row", "start", F.lit(4).alias("kind"), "end")
    base = found.where(F.size("base") > 0).dropDuplicates(["row"]).select("row", F.explode("base").alias("b")).select("row", "b.start", "b.kind", "b.end")
    spans = materialise(_apart(base.unionAll(terms)), "spans").select(F.col("row").alias("__row"), F.col("spans").alias("__spans"))
    whole = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__doc"), F.col(text_col).alias("__t"))
    maybe = F.coalesce(F.col("__t").rlike(MAYBE), F.lit(False))
    # only texts that may hold an entity are shuffled to their spans
    held = whole.where(maybe).select("__doc", text_key(F.col("__t")).alias("__key")).join(spans, F.col("__key") == F.col("__row"), "left").select("__doc", "__spans")
    out = held.unionAll(whole.where(~maybe).select("__doc", F.lit(None).cast(spans.schema["__spans"].dataType).alias("__spans")))
    was = F.col("__doc").getField(text_col)
    text = F.when(F.col("__spans").isNull(), was).otherwise(redacted(was, F.col("__spans")))
    return out.select(*[(text if c == text_col else F.col("__doc").getField(c)).alias(c) for c in docs.columns])
