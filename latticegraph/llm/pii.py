"""Personal data: pattern spans, and terms that give protected entities away.

DataFrame functions only. The values the patterns find are the protected
entities. Whatever words share a line with one are weighed by what they tell
about it: over all documents, the pointwise mutual information of word and
entity as a share of the entity's information content. Words whose share for any
entity reaches GENERALISE are generalised wherever they stand, in documents without
the entity too: to a name or a term of the kind of entity they give away, such as
``<NAME:EMAIL>``; those that reach REMOVE are cut. Every pair of word and entity is
weighed, those that stand in one line or in copies of one line too. Counts cover
every document, all in rows, and are made where the texts are.

Every pattern needs linear time: a run is entered only at its first character,
and loops are possessive. Offsets come from the lengths between the matches,
summed by doubling, so a text with many matches costs n log n.

Defined results: null text is empty and has no spans; a row without doc_id is
treated like any other; repeated rows give one row each; an empty table gives no
rows; further columns, clashing or not, are ignored by ``spans`` and kept by
``sanitise``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticegraph.llm.common import stored
from latticegraph.operators.joins import looked_up

#: Kinds in their order, with patterns in Java's syntax.
KINDS = ("email", "ip", "card", "phone")
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
GATES = {"email": "@", "ip": r"[0-9]\.[0-9]", "card": r"[0-9][\x20-]?[0-9]", "phone": r"\+[0-9]"}
WORD = r"\p{L}++"
GENERALISE, REMOVE = 0.7, 0.9
#: Terms to count are sent to all tasks only up to this number; beyond it they are joined by a shuffle.
SENT_TERMS = 100_000
#: Parts of a term in that shuffle, so that frequent words are spread.
SALTS = 32
SPAN = "array<struct<start: int, kind: int, end: int>>"


def _running(sizes: Column) -> Column:
    """Inclusive running sums of an int array."""
    steps = F.array(*[F.lit(1 << k) for k in range(26)])  # ``sizes`` is evaluated once, as the start value
    return F.aggregate(steps, sizes, lambda a, s: F.when(s < F.size(a), F.transform(a, lambda x, i: x + F.when(i >= s, F.get(a, i - s)).otherwise(F.lit(0)))).otherwise(a))


def matches(text: Column, pattern: str) -> Column:
    """array<struct<start, end, value>> of the leftmost non-overlapping matches, in code points."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    between = F.transform(F.split(text, pattern, -1), lambda x: F.length(x))
    both = F.struct(found.alias("found"), _running(between).alias("a"), _running(F.transform(found, lambda x: F.length(x))).alias("b"))
    # one struct, bound once by a one-element transform
    return F.get(
        F.transform(
            F.array(both),
            lambda s: F.transform(
                s["found"],
                lambda v, i: F.struct(
                    (F.get(s["a"], i) + F.when(i > 0, F.get(s["b"], i - 1)).otherwise(0)).cast("int").alias("start"),
                    (F.get(s["a"], i) + F.get(s["b"], i)).cast("int").alias("end"),
                    v.alias("value"),
                ),
            ),
        ),
        F.lit(0),
    )


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def _luhn(digits: Column) -> Column:
    places = F.sequence(F.lit(1), F.greatest(F.length(digits), F.lit(1)))
    digit = lambda i: F.substring(digits, F.length(digits) - i + 1, F.lit(1)).cast("int")
    doubled = lambda d: d * 2 - F.when(d > 4, 9).otherwise(0)
    total = F.aggregate(places, F.lit(0), lambda a, i: a + F.when(i % 2 == 0, doubled(digit(i))).otherwise(digit(i)))
    return total % 10 == 0


def _valid(kind: str, value: Column) -> Column:
    if kind == "ip":
        small = lambda part: F.length(part).between(1, 3) & (part.cast("int") <= 255)
        return F.forall(F.split(value, r"\."), lambda p: small(F.regexp_replace(p, "^0+(?=.)", "")))
    if kind == "card":
        return F.length(_digits(value)).between(12, 19) & _luhn(_digits(value))
    if kind == "phone":
        return F.length(_digits(value)).between(9, 15)
    return F.lit(True)


def base_of(kind: str, text: Column) -> Column:
    """Valid spans of one kind; texts without its marks skip the pattern."""
    gate = F.contains(text, F.lit("@")) if kind == "email" else text.rlike(GATES[kind])
    found = F.filter(matches(text, PATTERNS[kind]), lambda m: _valid(kind, m["value"]))
    return F.when(gate, found).otherwise(F.expr("cast(array() as array<struct<start: int, end: int, value: string>>)"))


def _marked(text: Column) -> Column:
    """Texts in which any pattern could match; the others need no closer look."""
    return F.contains(text, F.lit("@")) | text.rlike("[0-9]")


def with_base(docs: DataFrame) -> DataFrame:
    """__key (one per distinct row of id and text), doc_id, __text and an array column per kind."""
    text = F.coalesce("text", F.lit(""))
    rows = docs.select(_key(text).alias("__key"), "doc_id", text.alias("__text"))
    return rows.select("*", *[base_of(k, F.col("__text")).alias(k) for k in KINDS])


def _spans(kinds: tuple[str, ...]) -> Column:
    def of(n: int, k: str) -> Column:
        return F.transform(F.col(k), lambda m: F.struct(m["start"].alias("start"), F.lit(n).alias("kind"), m["end"].alias("end")))

    return F.array_sort(F.concat(*[of(n, k) for n, k in enumerate(kinds)]))


def _entities(kind: str) -> Column:
    return F.transform(F.col(kind), lambda m: F.struct(m["start"].alias("start"), F.concat_ws(":", F.lit(kind), F.lower(m["value"])).alias("entity")))


def _marks(kind: str) -> Column:
    return F.transform(F.col(kind), lambda m: F.struct(m["start"].alias("start"), m["end"].alias("end"), F.lit(f"<{kind.upper()}>").alias("mark")))


def _general(term: Column) -> Column:
    """What a word is generalised to: whether it is a name or another term, and the kind of entity it gives away."""
    name = F.substring(F.col("__text"), term["start"] + 1, F.lit(1)).rlike(r"\p{Lu}")
    return F.concat(F.when(name, "<NAME:").otherwise("<TERM:"), F.upper(term["kind"]), F.lit(">"))


def _key(text: Column) -> Column:
    """One per distinct pair of id and text."""
    return F.concat_ws("|", F.coalesce(F.col("doc_id").cast("string"), F.lit("-")), F.xxhash64(text).cast("string"), F.length(text).cast("string"))


def _classes(rows: DataFrame, of: str) -> DataFrame:
    """``of`` with c1, c2: one class for all that stand in the very same lines (two independent 64-bit hashes of the set)."""
    return rows.groupBy(of).agg(F.bit_xor(F.xxhash64("__key", "at")).alias("c1"), F.bit_xor(F.xxhash64("at", "__key", F.lit(1))).alias("c2"))


def telling(docs: DataFrame, least: float = GENERALISE) -> DataFrame:
    """term, share, kind: words that give some entity away, with the largest share over all entities and the first kind that reaches it.

    All four counts are of rows, repeated rows counting as often as they stand.
    Entities that stand in the same lines are weighed as one, and so are words as
    far as lines with entities go, so a line of many addresses and names makes few pairs.
    """
    size = sum((F.size(k) for k in KINDS), F.lit(0))
    marked = with_base(docs.where(_marked(F.col("text")))).where(size > 0)
    held = stored(marked.groupBy("__key").agg(*[F.first(c).alias(c) for c in ("__text", *KINDS)], F.count("*").alias("copies")))
    entity = F.concat(*[_entities(k) for k in KINDS])
    lines = held.select("__key", "copies", F.explode(matches(F.col("__text"), r"[^\n]++")).alias("l"), entity.alias("e"))
    inside = F.filter("e", lambda x: (x["start"] >= F.col("l.start")) & (x["start"] < F.col("l.end")))
    lines = lines.select("__key", "copies", F.col("l.start").alias("at"), F.col("l.value").alias("line"), F.array_distinct(F.transform(inside, lambda x: x["entity"])).alias("entities")).where(F.size("entities") > 0)
    terms = F.array_distinct(F.transform(F.regexp_extract_all("line", F.lit(WORD), F.lit(0)), F.lower))
    lines = stored(lines.select("__key", "copies", "at", "entities", terms.alias("terms")))
    mention = lines.select("__key", "copies", "at", F.explode("entities").alias("entity"))
    spoken = lines.select("__key", "at", F.explode("terms").alias("term"))

    # classes, then document counts of pairs of classes, classes of entities, terms and all
    kinds = F.array(*[F.lit(k) for k in KINDS])
    named = looked_up(mention, _classes(mention, "entity"), "entity", "__key")
    kind_of = F.array_position(kinds, F.substring_index("entity", ":", 1))
    entity_lines = stored(named.groupBy("__key", "at", "c1", "c2").agg(F.first("copies").alias("copies"), F.min(kind_of).alias("kind")))
    term_class = stored(_classes(spoken, "term"))
    term_lines = looked_up(spoken, term_class, "term", "__key").select("__key", "at", F.col("c1").alias("t1"), F.col("c2").alias("t2")).distinct()
    entities = entity_lines.groupBy("c1", "c2", "__key").agg(F.first("copies").alias("copies"), F.min("kind").alias("kind")).groupBy("c1", "c2").agg(F.sum("copies").alias("n_entity"), F.min("kind").alias("kind"))
    pairs = entity_lines.select("__key", "at", "c1", "c2", "copies").join(term_lines, ["__key", "at"]).groupBy("__key", "c1", "c2", "t1", "t2").agg(F.first("copies").alias("copies"))
    joint = stored(pairs.groupBy("c1", "c2", "t1", "t2").agg(F.sum("copies").alias("n_joint")).withColumn("c", F.struct("c1", "c2")))
    counted = looked_up(joint, entities.select(F.struct("c1", "c2").alias("c"), "n_entity", "kind"), "c", "t1").groupBy("t1", "t2", "n_joint", "n_entity").agg(F.min("kind").alias("kind"))
    spread = docs.select(F.explode(F.array_distinct(F.transform(F.split("text", r"\P{L}+"), F.lower))).alias("term"))
    wanted = term_class.select("term")
    if wanted.count() <= SENT_TERMS:
        spread = spread.join(F.broadcast(wanted), "term", "left_semi")
    frequency = spread.groupBy("term").agg(F.count("*").alias("n_term"))
    total = docs.count()
    weighed = term_class.select("term", F.col("c1").alias("t1"), F.col("c2").alias("t2")).join(frequency, "term").join(counted, ["t1", "t2"])
    bits = F.log(F.lit(float(total)) * F.col("n_joint") / (F.col("n_entity") * F.col("n_term"))) / F.log(F.lit(total + 1.0) / F.col("n_entity"))
    found = weighed.select("term", bits.alias("share"), "kind").where(F.col("share") >= least)
    best = found.groupBy("term").agg(F.max(F.struct("share", -F.col("kind"))).alias("b"))
    return best.select("term", "b.share", F.get(kinds, (-F.col("b.col2") - 1).cast("int")).alias("kind"))


def disclosing(docs: DataFrame, found: DataFrame) -> DataFrame:
    """Places of the terms ``found`` (term, share, kind) in all documents: __key, term_spans (start, end, share, kind), only for rows that have some."""
    text = F.coalesce("text", F.lit(""))
    words = docs.select(_key(text).alias("__key"), F.explode(matches(text, WORD)).alias("w"))
    words = words.select("__key", F.col("w.start").alias("start"), F.col("w.end").alias("end"), F.lower("w.value").alias("term"))
    found = stored(found)
    if found.count() <= SENT_TERMS:
        placed = words.join(F.broadcast(found), "term")
    else:
        salted = found.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))))
        placed = words.withColumn("salt", F.pmod(F.xxhash64("__key"), F.lit(SALTS))).join(salted, ["term", "salt"])
    return placed.groupBy("__key").agg(F.array_sort(F.collect_set(F.struct("start", "end", "share", "kind"))).alias("term_spans"))


def _outside() -> Column:
    """The term spans of a row that do not meet its pattern spans."""
    taken = F.concat(*[F.transform(F.col(k), lambda m: F.struct(m["start"].alias("start"), m["end"].alias("end"))) for k in KINDS])
    free = F.filter("term_spans", lambda w: ~F.exists(taken, lambda t: (t["start"] < w["end"]) & (w["start"] < t["end"])))
    return F.coalesce(free, F.expr(NO_TERMS))


NO_TERMS = "cast(array() as array<struct<start: int, end: int, share: double, kind: string>>)"


def spans(docs: DataFrame) -> DataFrame:
    """Per document: doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans (pattern spans and terms)."""
    base = with_base(docs).drop("__text")
    full = base.join(disclosing(docs, telling(docs)), "__key", "left").withColumn("term", _outside())
    names = F.array(*[F.lit(k) for k in (*KINDS, "term")])
    joined = lambda kinds: F.array_join(F.transform(_spans(kinds), lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")
    return full.select("doc_id", *[F.size(k).cast("long").alias(f"n_{k}") for k in KINDS], F.sha2(joined(KINDS).cast("binary"), 256).alias("base_sha256"), joined((*KINDS, "term")).alias("spans"))


def sanitise(docs: DataFrame) -> DataFrame:
    """``docs`` with pattern spans and telling words replaced by placeholders, or words cut where they tell nearly all.

    Texts in which nothing is found, null ones too, pass as they are.
    """
    text = F.coalesce("text", F.lit(""))
    names = docs.columns
    plain = docs.toDF(*[f"c{n}" for n in range(len(names))])
    own = dict(zip(names, plain.columns, strict=True))
    base = plain.withColumns({"text": F.col(own["text"]), "doc_id": F.col(own["doc_id"])}).withColumn("__text", text)
    base = base.select("*", _key(F.col("__text")).alias("__key"), *[base_of(k, F.col("__text")).alias(k) for k in KINDS])
    full = base.join(disclosing(docs, telling(docs)), "__key", "left").withColumn("__terms", _outside())
    marks = [_marks(k) for k in KINDS]
    marks.append(F.transform("__terms", lambda m: F.struct(m["start"].alias("start"), m["end"].alias("end"), F.when(m["share"] >= REMOVE, "").otherwise(_general(m)).alias("mark"))))
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    piece = lambda a, b: F.substring(F.col("__text"), a + 1, b - a)
    step = lambda acc, s: F.when(s["start"] < acc["at"], F.struct(F.greatest(acc["at"], s["end"]).alias("at"), acc["out"].alias("out"))).otherwise(F.struct(s["end"].alias("at"), F.concat(acc["out"], piece(acc["at"], s["start"]), s["mark"]).alias("out")))
    done = F.aggregate(F.array_sort(F.concat(*marks)), start, step, lambda acc: F.concat(acc["out"], piece(acc["at"], F.length("__text"))))
    marked = sum((F.size(k) for k in KINDS), F.size("__terms")) > 0
    return full.withColumn(own["text"], F.when(marked, done).otherwise(F.col(own["text"]))).select(*plain.columns).toDF(*names)
