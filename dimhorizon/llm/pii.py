"""Personal data by bootstrapped contextual extraction, with built-in functions only.

Seeds are what four patterns find: mail addresses, network addresses, card numbers (Luhn) and phone numbers; and a fifth kind, secrets, whose seeds are tokens of 32 hex digits or more. Tokens that hold a digit
or an @ are instances, and so are seeds with inner blanks and numbers of 4 to 19 digits with inner blanks (the token at the head of one is no instance of its own);
the one and the two words before them are lexical patterns. In each round a pattern's confidence for a kind is the
score of its instances of that kind over its distinct instances, and an instance's score is the best confidence of its patterns. Patterns
with `support` distinct known instances and confidence of `sure` make their unseen instances known, which count in the next round; rounds end
when none is new, or after `rounds` where that is given. Known instances, and the seeds of the fifth kind, are added as spans of their kind wherever they occur outside the base patterns' spans.

The patterns are written so that a failed start costs no backtracking (possessive; a run is entered at its head or where the last match ended), with the same matches as their plain forms.
Nulls: a null text is the empty text, without spans; a null doc_id is carried. Repeated rows are treated alike. Other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import durable, table

KINDS = ("email", "ip", "card", "phone")
SECRET, HEX = "secret", r"^[0-9a-f]{32,}+$"
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
TOKEN = r"(?<!\S)[^\s0-9@]*+[0-9@]\S*+"
RUN = r"(?<!\S)[+(\[]*+[0-9](?:[\x20().\[\]/-]*+[0-9])*+\S*+"
_SPANS = "array<struct<start:bigint,end:bigint,hit:string,gap:string>>"


def _matches(text: Column, pattern: str, needs: Column) -> Column:
    """Spans of the leftmost matches, by the lengths of what lies between them."""
    hits = F.when(needs, F.regexp_extract_all(text, F.lit(pattern), F.lit(0))).otherwise(F.expr("cast(array() as array<string>)"))
    gaps = F.when(needs, F.split(text, pattern, -1)).otherwise(F.expr("cast(array() as array<string>)"))
    pairs = F.zip_with(hits, gaps, lambda m, g: F.struct(m.alias("hit"), g.alias("gap")))
    return _bound(pairs, _placed)


def _bound(value: Column, use) -> Column:
    """use(value), with value worked out once however often use mentions it."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def _placed(pairs: Column) -> Column:
    """Spans of (hit, gap before it) pairs. Arrays grow by copying, so blocks of about the root of their number are summed up, then moved to where they begin."""
    zero = F.struct(F.lit(0).cast("long").alias("at"), F.expr(f"cast(array() as {_SPANS})").alias("spans"))

    def add(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.length(x["gap"])
        end = start + F.length(x["hit"])
        one = F.array(F.struct(start.cast("long").alias("start"), end.cast("long").alias("end"), x["hit"].alias("hit"), x["gap"].alias("gap")))
        return F.when(x["hit"].isNull(), acc).otherwise(F.struct(end.cast("long").alias("at"), F.concat(acc["spans"], one).alias("spans")))

    size = F.greatest(F.lit(1), F.ceil(F.sqrt(F.size(pairs))).cast("int"))
    blocks = F.transform(F.sequence(F.lit(0), F.floor((F.size(pairs) - 1) / size).cast("int")), lambda b: F.aggregate(F.slice(pairs, b * size + 1, size), zero, add))

    def joined(own: Column) -> Column:
        none = F.struct(F.lit(0).cast("long").alias("at"), F.expr("cast(array() as array<bigint>)").alias("starts"))
        starts = F.aggregate(own, none, lambda acc, x: F.struct((acc["at"] + x["at"]).alias("at"), F.concat(acc["starts"], F.array(acc["at"])).alias("starts")), lambda acc: acc["starts"])
        moved = F.zip_with(own, starts, lambda x, base: F.transform(x["spans"], lambda v: F.struct((v["start"] + base).alias("start"), (v["end"] + base).alias("end"), v["hit"].alias("hit"), v["gap"].alias("gap"))))
        return F.flatten(moved)

    return F.when(F.size(pairs) > 0, _bound(blocks, joined)).otherwise(F.expr(f"cast(array() as {_SPANS})"))


def _luhn(digits: Column) -> Column:
    def add(acc: Column, i: Column) -> Column:
        d = F.substring(digits, (F.length(digits) - i + 1).cast("int"), F.lit(1)).cast("int")
        twice = d * 2
        return acc + F.when(i % 2 == 1, d).otherwise(twice - F.when(twice > 9, 9).otherwise(0))

    return F.aggregate(F.sequence(F.lit(1), F.length(digits)), F.lit(0), add) % 10 == 0


def _holds(kind: str, hit: Column) -> Column:
    if kind == "ip":
        return hit.rlike(r"^(?:0*+(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[0-9]{1,2})?(?:\.|$)){4}$")
    if kind == "card":
        digits = F.regexp_replace(hit, r"[\x20-]", "")
        return F.when(F.length(digits).between(16, 19), _luhn(digits)).otherwise(False)
    if kind == "phone":
        return F.length(F.regexp_replace(hit, "[^0-9]", "")).between(8, 15)
    return F.lit(True)


def seeds(docs: DataFrame) -> DataFrame:
    """(doc_id, copy, email, ip, card, phone, tokens, runs): spans of the base patterns, of candidate tokens and of candidate numbers with inner blanks."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    t = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("copy"))
    c = F.col("text")
    digit = c.rlike("[0-9]")
    needs = {"email": c.contains("@"), "ip": c.rlike(r"[0-9]\.[0-9]++\.[0-9]"), "card": c.rlike(r"[0-9](?:[\x20-]?[0-9]){15}"), "phone": c.contains("+")}

    def base(kind: str) -> Column:
        kept = F.filter(_matches(c, PATTERNS[kind], needs[kind]), lambda x: _holds(kind, x["hit"]))
        hit = lambda x: F.when(x["hit"].contains(" "), F.lower(x["hit"]))
        return F.transform(kept, lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end"), hit(x).alias("hit"), F.when(x["hit"].contains(" "), before(x["gap"])).alias("lead")))

    # as for tokens: the last two words, no further back than the last token
    def before(gap: Column) -> Column:
        words = F.filter(F.split(F.lower(gap), r"\s+"), lambda w: w.rlike(r"[^(\[{<'\x22]"))
        one, two = F.try_element_at(words, F.lit(-1)), F.try_element_at(words, F.lit(-2))
        digit = r"[0-9@]"
        return F.when(one.isNull() | one.rlike(digit), "").when(two.isNull() | two.rlike(digit), one).otherwise(F.concat_ws(" ", two, one))

    # the words before a token are the last of the gap before it
    def token(x: Column) -> Column:
        core = F.rtrim(x["hit"], F.lit(".,;:!?)]}>'\""))
        head = F.length(core) - F.length(F.ltrim(core, F.lit("([{<'\"")))
        words = F.filter(F.split(x["gap"], r"\s+"), lambda w: w != "")
        return F.struct((x["start"] + head).alias("start"), (x["start"] + F.length(core)).alias("end"), F.lower(F.ltrim(core, F.lit("([{<'\""))).alias("hit"), F.lower(F.array_join(F.when(F.size(words) > 2, F.slice(words, F.size(words) - 1, 2)).otherwise(words), " ")).alias("lead"))

    def run(x: Column) -> Column:
        core = F.rtrim(x["hit"], F.lit(".,;:!?)]}>'\""))
        core = F.when(core.rlike(r"[)\]]"), core).otherwise(F.ltrim(core, F.lit("([")))
        start = x["start"] + F.when(F.substring(x["hit"], 1, 1) == F.substring(core, 1, 1), 0).otherwise(F.length(x["hit"]) - F.length(F.ltrim(x["hit"], F.lit("(["))))
        first = start + F.length(core) - F.length(F.ltrim(core, F.lit("([{<'\"")))
        return F.struct(start.alias("start"), (start + F.length(core)).alias("end"), first.alias("first"), core.alias("hit"), before(x["gap"]).alias("lead"))

    number = lambda x: x["hit"].rlike(r"^[+(\[]*[0-9][\x20().\[\]/0-9-]*$") & x["hit"].contains(" ") & F.length(F.regexp_replace(x["hit"], "[^0-9]", "")).between(4, 19)
    runs = F.filter(F.transform(_matches(c, RUN, c.rlike(r"[0-9][().\[\]/-]*+\x20[\x20().\[\]/-]*+[0-9]")), run), number)
    tokens = F.transform(_matches(c, TOKEN, digit | c.contains("@")), token)
    return t.select("doc_id", "copy", *(base(k).alias(k) for k in KINDS), tokens.alias("tokens"), runs.alias("runs"))


def _candidates(found: DataFrame) -> DataFrame:
    """One row an instance: its place, kind if it is a seed or one begins in it, whether a seed covers any of it, whether it is the head of a longer one."""
    x = F.col("t")
    spaced = lambda s: s["hit"].isNotNull()
    begins = lambda k: F.exists(k, lambda s: ~spaced(s) & (s["start"] >= x["start"]) & (s["start"] < x["end"]))
    touches = lambda k, t: F.exists(k, lambda s: (s["start"] < t["end"]) & (s["end"] > t["start"]))
    kind, covered = F.lit(None).cast("string"), F.lit(False)
    for k in reversed(KINDS):
        kind, covered = F.when(begins(k), k).otherwise(kind), covered | touches(k, x)
    kind = F.when(kind.isNull() & ~covered & x["hit"].rlike(HEX), SECRET).otherwise(kind)
    free = F.filter("runs", lambda r: ~(touches("email", r) | touches("ip", r) | touches("card", r) | touches("phone", r)))
    own = found.where(F.size("tokens") > 0).withColumn("runs", F.when(F.size("runs") > 0, free).otherwise(F.col("runs")))
    head = F.exists("runs", lambda r: r["first"] == x["start"])
    names = ("doc_id", "copy", "start", "end", "hit", "lead", "kind", "covered", "head")
    rows = own.select("doc_id", "copy", *KINDS, "runs", F.explode("tokens").alias("t"))
    rows = rows.select("doc_id", "copy", "t.start", "t.end", "t.hit", "t.lead", kind.alias("kind"), covered.alias("covered"), head.alias("head"))
    whole = lambda a, k, c: F.transform(a, lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["hit"].alias("hit"), s["lead"].alias("lead"), F.lit(k).cast("string").alias("kind"), F.lit(c).alias("covered"), F.lit(False).alias("head")))
    longer = F.concat(*(whole(F.filter(k, spaced), k, True) for k in KINDS), whole("runs", None, False))
    more = own.where(F.size("runs") + sum(F.size(k) for k in KINDS) > 0).select("doc_id", "copy", F.explode(longer).alias("t")).select("doc_id", "copy", "t.*")
    return rows.select(*names).unionByName(more.select(*names)).where("end > start")


def discover(candidates: DataFrame, rounds: int | None = None, support: int = 3, sure: float = 0.9) -> DataFrame:
    """(hit, kind): instances that patterns make known, seeds left out."""
    two = F.col("lead")
    patterns = F.filter(F.array_distinct(F.array(two, F.substring_index("lead", " ", -1))), lambda p: p != "")
    usable = candidates.where("kind is not null or not (covered or head)").where((F.length("hit") >= 6) & (F.col("hit").contains("@") | (F.length(F.regexp_replace("hit", "[^0-9]", "")) >= 4)))
    edges = durable(usable.select("hit", "kind", F.explode(patterns).alias("pattern")).groupBy("pattern", "hit").agg(F.max("kind").alias("kind")))
    known = edges.where("kind is not null").groupBy("hit").agg(F.max("kind").alias("kind")).withColumns({"score": F.lit(1.0), "seed": F.lit(True)})
    done = 0
    while rounds is None or done < rounds:
        scored = edges.select("pattern", "hit").join(known, "hit", "left")
        by_kind = scored.groupBy("pattern", "kind").agg(F.sum("score").alias("mass"), F.count("*").alias("n"), F.count("score").alias("held"))
        best = by_kind.groupBy("pattern").agg(F.sum("n").alias("n"), F.max(F.when(F.col("kind").isNotNull(), F.struct("mass", "held", "kind"))).alias("top"))
        trusted = best.where((F.col("top.held") >= support) & (F.col("top.mass") >= sure * F.col("n"))).select("pattern", F.col("top.kind").alias("kind"), (F.col("top.mass") / F.col("n")).alias("conf"))
        fresh = edges.join(known, "hit", "left_anti").select("pattern", "hit").join(trusted, "pattern").groupBy("hit").agg(F.max(F.struct("conf", "kind")).alias("top"))
        new = durable(fresh.select("hit", F.col("top.kind").alias("kind"), F.col("top.conf").alias("score"), F.lit(False).alias("seed")))
        if new.isEmpty():
            break
        known = durable(known.unionByName(new))
        done += 1
    return known.where("not seed").select("hit", "kind")


def personal_data(docs: DataFrame, rounds: int | None = None, support: int = 3, sure: float = 0.9) -> DataFrame:
    """Counts and spans of the base patterns of each whole text, and all spans with what the contexts add."""
    found = durable(seeds(docs))
    candidates = _candidates(found)
    new = discover(candidates, rounds, support, sure)
    places = candidates.where("not covered").select("doc_id", "copy", "start", "end", "hit").join(new.withColumnRenamed("kind", "found"), "hit").drop("hit")
    places = places.unionByName(candidates.where(F.col("kind") == SECRET).select("doc_id", "copy", "start", "end", F.col("kind").alias("found")))
    order = F.element_at(F.create_map(*(x for i, k in enumerate((*KINDS, SECRET)) for x in (F.lit(k), F.lit(i)))), F.col("found"))
    added = places.groupBy(F.col("doc_id").alias("id"), F.col("copy").alias("same")).agg(F.collect_set(F.struct(order.alias("order"), "start", "end")).alias("added"))
    # a part of what was added is no span of its own
    inside = lambda x, y: (y["start"] <= x["start"]) & (y["end"] >= x["end"]) & (y["end"] - y["start"] > x["end"] - x["start"])
    added = added.withColumn("added", F.filter("added", lambda x: ~F.exists("added", lambda y: inside(x, y))))
    rows = found.drop("tokens", "runs").join(added, F.col("doc_id").eqNullSafe(F.col("id")) & (F.col("copy") == F.col("same")), "left")

    def ordered(i: int, kind: str) -> Column:
        return F.transform(kind, lambda s: F.struct(F.lit(i).alias("order"), s["start"].alias("start"), s["end"].alias("end")))

    base = F.concat(*(ordered(i, k) for i, k in enumerate(KINDS)))
    every = F.when(F.col("added").isNull(), base).otherwise(F.array_sort(F.concat(base, F.col("added"))))
    names = F.array(*map(F.lit, (*KINDS, SECRET)))
    secrets = F.coalesce(F.size(F.filter("added", lambda s: s["order"] == len(KINDS))), F.lit(0)).cast("long")
    line = lambda a: F.array_join(F.transform(a, lambda s: F.concat_ws(":", F.get(names, s["order"]), s["start"].cast("string"), s["end"].cast("string"))), ",")
    return rows.select("doc_id", *(F.size(k).cast("long").alias(f"n_{k}") for k in KINDS), F.sha2(line(base), 256).alias("base_sha256"), line(every).alias("spans"), secrets.alias("n_secret"), F.coalesce(F.size("added"), F.lit(0)).cast("long").alias("n_added"))


def op8_contextual_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return personal_data(table(spark, sf_dir, "documents"))
