"""Personal data by bootstrapped contextual extraction, in DataFrame functions only.

Base entities (e-mail, IPv4, payment card, phone) are found by fixed patterns, leftmost
and non-overlapping for each kind; a match that fails its check is dropped.  Offsets are
code points: the text between matches (``split``) and the matches (``regexp_extract_all``)
alternate, so running sums of their lengths are the offsets.  Matches may only begin where
the character before cannot belong to them (or where the last match ended), which leaves
the leftmost matches as they are and keeps long runs linear.

Bootstrapping.  Seeds are the base entities and secrets (bare words of 32 to 64 hexadecimal
digits, lower case); the spans of secrets that touch no base span are added ones.  A lexical pattern is a kind and the one or
two whole words before the word in which an entity begins.  All patterns that precede enough
distinct seeds, and whose words do so often enough of all times, enter a graph of patterns and
instances: the base span of the kind that begins in the word after the pattern, or else the
words there that carry digits or at signs, as many as the pattern's seeds have at most.  Spark
scores the graph iteratively: a pattern's score is the occurrence-weighted mean of its
instances' scores; an instance that is a seed has the score 1, another one the noisy-or of
its patterns' scores.  Instances of high-confidence patterns that carry a digit or an at sign
become new spans of the pattern's kind, unless they touch a base span, and seeds for further
patterns, until no new one is admitted.

The corpus is scanned for at most ``most_patterns`` patterns at a time, so the table that
is broadcast to the corpus scan is bounded.  Null and empty texts have no spans; a null id is
an id; equal rows get equal results; very long texts are read whole, and work is linear in their
words; an empty table gives none.  Columns of any name may stand beside the text.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, fresh, whole_text

KINDS = ("email", "ip", "card", "phone")
#: Kinds whose seeds are no base entities; their spans are among the added ones.
MORE = ("secret",)
ALL = KINDS + MORE
_USER = "A-Za-z0-9._%+-"
#: Possessive groups and start conditions keep the matches of the plain patterns (see above).
PATTERNS = {
    "email": rf"(?:\G|(?<![{_USER}]))[{_USER}]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++(?:\.[0-9]++){3}",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    "secret": r"(?<![A-Za-z0-9])(?=[a-f]*+[0-9])[0-9a-f]{32,64}+(?![A-Za-z0-9])",
}
WORDS = r"\S+"
SPANS = "array<struct<start:int,rank:int,end:int,kind:string,value:string>>"
#: Words up to which cues are sought as literals.
LITERALS = 4096


def spans(text: Column, pattern: str) -> Column:
    """All matches as (start, end, value), in code points."""
    p = F.lit(pattern)
    return F.struct(F.regexp_extract_all(text, p, F.lit(0)).alias("found"), F.split(text, pattern, -1).alias("between"))


def placed(c: Column, rank: int, kind: str) -> Column:
    """The spans, among those of a struct made by spans(), that pass the kind's check: one walk, which only grows by what passes."""
    n = F.size(c["found"])
    start = F.struct(F.lit(0).alias("at"), F.array().cast(SPANS).alias("out"))

    def step(acc: Column, i: Column) -> Column:
        value = F.get(c["found"], i)
        begin = acc["at"] + F.length(F.get(c["between"], i))
        end = begin + F.length(value)
        span = F.struct(begin.alias("start"), F.lit(rank).alias("rank"), end.alias("end"), F.lit(kind).alias("kind"), value.alias("value"))
        return F.struct(end.alias("at"), F.when(passes(kind, value), F.concat(acc["out"], F.array(span))).otherwise(acc["out"]).alias("out"))

    return F.when(n > 0, F.aggregate(F.sequence(F.lit(0), n - 1), start, step)["out"]).otherwise(F.array().cast(SPANS))


def digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def luhn(number: Column) -> Column:
    """Whether a string of digits passes: every second digit from the right is doubled, nines cast out."""
    n = F.length(number)

    def value(i: Column) -> Column:
        d = number.substr(i, F.lit(1)).cast("int")
        twice = d * 2
        return F.when((n - i) % 2 == 1, F.when(twice > 9, twice - 9).otherwise(twice)).otherwise(d)

    return F.aggregate(F.sequence(F.lit(1), n), F.lit(0), lambda acc, i: acc + value(i)) % 10 == 0


def passes(kind: str, value: Column) -> Column:
    if kind == "ip":
        return F.forall(F.split(value, r"\."), lambda x: (F.length(F.ltrim(F.lit("0"), x)) <= 3) & (F.coalesce(F.right(x, F.lit(3)).cast("int"), F.lit(0)) <= 255))
    n = F.length(digits(value))
    if kind == "card":
        return (n >= 12) & (n <= 19) & F.when((n >= 12) & (n <= 19), luhn(digits(value))).otherwise(False)
    if kind == "phone":
        return (n >= 9) & (n <= 15)
    return F.lit(True)


def _checked(raw: Column, rank: int, kind: str) -> Column:
    return F.coalesce(F.when(raw.isNotNull(), placed(raw, rank, kind)), F.array().cast(SPANS))


def _count(kind: str) -> Column:
    return F.size(F.filter("base", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")


def base_entities(df: DataFrame, text: str = "text", base: str = "base", more: str = "more") -> DataFrame:
    """df with the columns base and more (base kinds; the others' spans clear of them): arrays of (start, rank, end, kind, value) by start, then kind as listed."""
    t = F.col(f"`{text}`")
    hexa = t.rlike("[0-9a-f]{32}")
    might = {"email": F.contains(t, F.lit("@")), "ip": t.rlike(r"[0-9]\.[0-9]"), "card": t.rlike("[0-9]"), "phone": F.contains(t, F.lit("+")), "secret": hexa}
    raw, at = fresh([*df.columns, base, more], *[f"raw_{k}" for k in ALL]), fresh([*df.columns, base, more], *[f"at_{k}" for k in ALL])
    out = df
    for k, c in zip(ALL, raw):
        out = out.withColumn(c, F.when(might[k], spans(t, PATTERNS[k])))
    for r, (k, c, a) in enumerate(zip(ALL, raw, at)):
        out = out.withColumn(a, _checked(F.col(c), r, k))
    out = out.withColumn(base, F.array_sort(F.concat(*[F.col(a) for a in at[: len(KINDS)]])))
    out = out.withColumn(more, clear_of(F.array_sort(F.concat(*[F.col(a) for a in at[len(KINDS) :]])), F.col(base)))
    return out.drop(*raw, *at)


def listed(c: Column) -> Column:
    """kind:start:end, comma-joined."""
    return F.array_join(F.transform(c, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")


def normal(word: Column) -> Column:
    return F.regexp_replace(F.lower(word), "[0-9]", "0")


def cues(left: Column) -> Column:
    """The one and the two whole words before the word in which an entity begins, given the text at its left."""
    back = F.reverse(left)
    one = normal(F.reverse(F.regexp_extract(back, r"^\S*+\s++(\S++)", 1)))
    two = normal(F.reverse(F.regexp_extract(back, r"^\S*+\s++\S++\s++(\S++)", 1)))
    return paired(two, one)


def paired(two: Column, one: Column) -> Column:
    """Cues of the word before and the one before that (null or empty if there is none)."""
    return F.when(F.coalesce(one, F.lit("")) == "", F.array().cast("array<string>")).when(F.coalesce(two, F.lit("")) == "", F.array(one)).otherwise(F.array(one, F.concat_ws(" ", two, one)))


def word_at(left: Column) -> Column:
    """Number of the word in which an entity begins, given the text at its left."""
    return F.regexp_count(left, F.lit(WORDS)) - F.right(left, F.lit(1)).rlike(r"\S").cast("int")


def spaced(value: Column) -> Column:
    return F.regexp_replace(value, r"\s+", " ")


def run_length(words: Column) -> Column:
    """How many of the words an instance takes: those with a digit or an at sign, up to closing punctuation; one at least."""
    ok = F.transform(words, lambda w, i: w.rlike("[0-9@]") & ((i == 0) | ~F.coalesce(F.get(words, i - 1), F.lit("")).rlike("[.,;:!?]$")))
    stop = F.array_position(ok, F.lit(False)).cast("int")
    return F.when(stop == 0, F.size(words)).otherwise(F.greatest(stop - 1, F.lit(1)))


def bare(word: Column) -> Column:
    """A word without closing punctuation."""
    return F.regexp_replace(word, r"[.,;:!?)\]}\"'>]+$", "")


def detect(df: DataFrame, scratch: Scratch, text: str = "text", row_id: str = "doc_id", **options) -> DataFrame:
    """doc_id, key (hash of the text), base and added spans of every row; options as for bootstrap()."""
    base, added = bootstrap(df, scratch, text, row_id, **options)
    if added is None:
        return base.select("doc_id", "key", "base", F.col("more").alias("added"))
    some = base.join(added, base["doc_id"].eqNullSafe(added["doc_id"]) & (base["key"] == added["key"]), "left")
    return some.select(base["doc_id"], base["key"], "base", all_added(F.col("added"), F.col("base"), F.col("more")).alias("added"))


def all_added(added: Column, base: Column, more: Column) -> Column:
    return F.array_sort(F.concat(more, clear_of(added, F.concat(base, more))))


def clear_of(added: Column, base: Column) -> Column:
    """Added spans that touch no base span; none for null."""
    return F.coalesce(F.filter(added, lambda a: ~F.exists(base, lambda b: (a["start"] < b["end"]) & (b["start"] < a["end"]))), F.array().cast(SPANS))


def bootstrap(
    df: DataFrame,
    scratch: Scratch,
    text: str = "text",
    row_id: str = "doc_id",
    min_seeds: int = 5,
    admission: float = 0.2,
    confidence: float = 0.6,
    most_patterns: int = 512,
    rounds: int = 3,
) -> tuple[DataFrame, DataFrame | None]:
    """The base spans of every row, and doc_id, key and added spans of the rows in which patterns found more."""
    rows = df.select(F.col(row_id).alias("doc_id"), whole_text(text).alias("text"))
    keyed = rows.withColumn("key", F.xxhash64("text", F.lit(7)))
    left = lambda x: F.col("text").substr(F.lit(1), x["start"])
    seed = lambda x: F.struct(x["kind"].alias("kind"), spaced(x["value"]).alias("value"), x["start"].alias("start"), word_at(left(x)).alias("word"), F.size(F.split(x["value"], r"\s+")).alias("words"), cues(left(x)).alias("cues"))
    base = scratch.table(base_entities(keyed).select("doc_id", "key", "base", "more", F.transform(F.concat("base", "more"), seed).alias("seeds")), "base")
    seeds = base.filter(F.size("seeds") > 0).select("doc_id", "key", F.explode("seeds").alias("s")).select("doc_id", "key", "s.*")
    known = scratch.table(seeds.select("kind", F.lower("value").alias("value")).distinct(), "known")
    places = seeds.groupBy(F.col("doc_id").alias("__id"), F.col("key").alias("__key"), F.col("kind").alias("__kind"), F.col("word").alias("__word")).agg(F.min(F.struct("start", "value", "words")).alias("own"))
    told, edges, done, hits = seeds.select("kind", "value", "words", "cues"), None, None, None
    turn = 0
    while True:  # each turn admits a pattern at least, and the corpus has finitely many
        evidence = told if hits is None else told.unionByName(hits.select("kind", "value", "words", "cues"))
        supports = evidence.withColumn("cue", F.explode("cues")).groupBy("kind", "cue").agg(F.approx_count_distinct("value", 0.02).alias("seeds"), F.count("*").alias("hits"), F.max("words").alias("words"))
        pool = supports.filter(F.col("seeds") >= min_seeds)
        pool = scratch.table(pool if done is None else pool.join(done, ["kind", "cue"], "left_anti"), f"pool{turn}")
        if pool.isEmpty():
            break
        admitted = scratch.table(pool.join(_totals(rows, pool), "cue").filter(F.col("hits") >= admission * F.col("total")), f"admitted{turn}")
        portion, n = [], 0
        for r in admitted.orderBy(F.desc("seeds"), "kind", "cue").select("kind", "cue", "words").toLocalIterator():
            portion.append(tuple(r))
            if len(portion) == most_patterns:
                edges, portion, n = _more(edges, _edges(keyed, places, portion, scratch, f"edges{turn}-{n}")), [], n + 1
        if portion:
            edges, n = _more(edges, _edges(keyed, places, portion, scratch, f"edges{turn}-{n}")), n + 1
        if not n:
            break
        done = _more(done, admitted.select("kind", "cue"))
        hits = _score(edges, known, scratch, confidence, rounds, turn)
        turn += 1
    return base, None if hits is None else _placed_hits(keyed, hits)


def _more(out: DataFrame | None, more: DataFrame) -> DataFrame:
    return more if out is None else out.unionByName(more)


def _totals(rows: DataFrame, pool: DataFrame) -> DataFrame:
    """cue, total: how often each cue of the pool precedes a word, by counts of words and pairs of words."""
    few = [r[0] for r in pool.select(F.explode(F.split("cue", " ")).alias("w")).distinct().limit(LITERALS + 1).collect()]
    words = rows.select(F.explode(F.array(F.regexp_extract_all(normal(F.col("text")), F.lit(WORDS), F.lit(0)))).alias("w")).filter(F.size("w") > 1)
    known = (lambda x: x.isin(few)) if len(few) <= LITERALS else (lambda x: F.lit(True))  # spares words that no cue has; the totals are the same without
    at = F.filter(F.sequence(F.lit(0), F.size("w") - 2), lambda i: known(F.get("w", i)))
    pair = F.transform(at, lambda i: F.struct(F.get("w", i).alias("last"), F.when(known(F.get("w", i - 1)), F.get("w", i - 1)).alias("prev")))
    word = words.select(F.explode(pair).alias("p")).select("p.*")
    counts = word.groupBy("prev", "last").agg(F.count("*").alias("n"))
    both = counts.select(F.explode(F.when(F.col("prev").isNull(), F.array("last")).otherwise(F.array(F.col("last"), F.concat_ws(" ", "prev", "last")))).alias("cue"), "n")
    return both.groupBy("cue").agg(F.sum("n").alias("total"))


def _edges(keyed: DataFrame, places: DataFrame, portion: list, scratch: Scratch, name: str) -> DataFrame:
    """Instances of a portion of patterns: doc_id, key, kind, cue, at (number of the first word), words, value and cues.

    Where a base span of the pattern's kind begins in the word, it is the instance; else the words of run_length(), at
    most as many as the pattern's seeds have.
    """
    cue = keyed.sparkSession.createDataFrame(portion, "kind string, cue string, words int").select("*", F.element_at(F.split("cue", " "), -1).alias("last"), F.contains("cue", F.lit(" ")).alias("two"))
    lasts, longest = sorted({c.split(" ")[-1] for _, c, _ in portion}), max(n for _, _, n in portion)
    own_words = lambda t: F.regexp_extract_all(t, F.lit(WORDS), F.lit(0))  # noqa: E731  the same ones, as they are and normal
    both = F.explode(F.array(F.struct(own_words(F.col("text")).alias("w"), own_words(normal(F.col("text"))).alias("n")))).alias("b")
    words = keyed.select("doc_id", "key", both).select("doc_id", "key", "b.*").filter(F.size("w") > 1)
    at = F.filter(F.sequence(F.lit(0), F.size("w") - 2), lambda i: F.get("n", i).isin(lasts))
    near = F.transform(at, lambda i: F.struct(i.alias("pos"), F.get("n", i).alias("last"), F.get("n", i - 1).alias("prev"), F.slice("w", i + 2, F.lit(longest)).alias("run")))
    word = words.select("doc_id", "key", F.explode(near).alias("p")).select("doc_id", "key", "p.*")
    met = word.join(F.broadcast(cue), "last").filter(~F.col("two") | (F.concat_ws(" ", "prev", "last") == F.col("cue")))
    met = met.withColumn("run", F.slice("run", F.lit(1), F.col("words"))).withColumn("words", run_length(F.col("run"))).withColumn("run", F.slice("run", F.lit(1), F.col("words")))
    met = met.select("doc_id", "key", "kind", "cue", (F.col("pos") + 1).alias("at"), "words", bare(F.array_join("run", " ")).alias("value"), paired(F.col("prev"), F.col("last")).alias("cues"))
    own = met.join(places, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("key") == F.col("__key")) & (F.col("kind") == F.col("__kind")) & (F.col("at") == F.col("__word")), "left")
    return scratch.table(own.select("doc_id", "key", "kind", "cue", "at", F.coalesce("own.words", "words").alias("words"), F.coalesce("own.value", "value").alias("value"), "cues"), name)


def _score(edges: DataFrame, known: DataFrame, scratch: Scratch, confidence: float, rounds: int, turn: int) -> DataFrame:
    """Scores the graph of admitted patterns and their instances: doc_id, key, kind, at, words, value and cues of what is new."""
    graph = scratch.table(edges.groupBy("kind", "cue", F.lower("value").alias("value")).agg(F.count("*").alias("n")), f"graph{turn}")
    score = graph.join(known.withColumn("seed", F.lit(1.0)), ["kind", "value"], "left").withColumn("score", F.coalesce("seed", F.lit(0.0)))
    for r in range(rounds):
        pattern = score.groupBy("kind", "cue").agg((F.sum(F.col("n") * F.col("score")) / F.sum("n")).alias("p"))
        doubt = score.select("kind", "cue", "value", "n", "seed").join(pattern, ["kind", "cue"])
        noisy = doubt.groupBy("kind", "value").agg((1 - F.exp(F.sum(F.log(F.greatest(1 - F.col("p"), F.lit(1e-9)))))).alias("or"))
        score = scratch.table(doubt.join(noisy, ["kind", "value"]).select("kind", "cue", "value", "n", "seed", "p", F.coalesce("seed", F.col("or")).alias("score")), f"score{turn}-{r}")
    sure = score.filter((F.col("p") >= confidence) & (F.col("score") >= confidence) & F.col("seed").isNull() & F.col("value").rlike("[0-9@]")).select("kind", "cue", "value").distinct()
    hits = edges.withColumn("low", F.lower("value")).join(sure.withColumnRenamed("value", "low"), ["kind", "cue", "low"], "left_semi")
    return scratch.table(hits.select("doc_id", "key", "kind", "at", "words", "value", "cues").distinct(), f"hits{turn}")


def _placed_hits(keyed: DataFrame, hits: DataFrame) -> DataFrame:
    """doc_id, key and added spans of the hits, by the places of their words in the text."""
    some = hits.groupBy("doc_id", "key").agg(F.collect_set(F.struct("at", "words", "kind")).alias("hits")).toDF("__id", "__key", "hits")
    whole = keyed.join(some, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("key") == F.col("__key"))).withColumn("__w", spans(F.col("text"), WORDS))
    rank = reduce(lambda acc, k: acc.when(F.col("h.kind") == k[1], F.lit(k[0])), enumerate(ALL), F.when(F.lit(False), F.lit(0)))
    before = lambda i: F.aggregate(F.slice("__w.found", F.lit(1), i), F.lit(0), lambda a, x: a + F.length(x)) + F.aggregate(F.slice("__w.between", F.lit(1), i + 1), F.lit(0), lambda a, x: a + F.length(x))
    last = F.col("h.at") + F.col("h.words") - 1
    found = whole.select("doc_id", "key", "text", "__w", F.explode("hits").alias("h")).select("doc_id", "key", "text", before(F.col("h.at")).alias("start"), rank.alias("rank"), (before(last) + F.length(bare(F.get("__w.found", last)))).cast("int").alias("end"), F.col("h.kind").alias("kind"))
    span = F.struct("start", "rank", "end", "kind", F.col("text").substr(F.col("start") + 1, F.col("end") - F.col("start")).alias("value"))
    return found.groupBy("doc_id", "key").agg(F.array_sort(F.collect_set(span)).alias("added"))


def report(found: DataFrame) -> DataFrame:
    """doc_id, counts of base entities by kind, base_sha256, all spans and their number."""
    both = F.array_sort(F.concat("base", "added"))
    return found.select("doc_id", *map(_count, KINDS), F.sha2(listed(F.col("base")), 256).alias("base_sha256"), listed(both).alias("spans"), F.size(both).cast("long").alias("n_spans"))


def mask(df: DataFrame, scratch: Scratch, text: str = "text", row_id: str = "doc_id", **options) -> DataFrame:
    """df with each span of its text replaced by its kind in angle brackets.

    Of spans that overlap, the first one's kind stands for all of them.  Base spans are found again in the row itself,
    so texts are shuffled only if patterns have added spans.  A null text stays null.
    """
    _, added = bootstrap(df, scratch, text, row_id, **options)
    names = df.columns
    plain, base, more, put, key, mark, hit = fresh(names, "plain", "base", "more", "put", "key_of", "id_of", "hit")
    t = whole_text(plain)
    own = base_entities(df.withColumn(plain, F.col(f"`{text}`")), plain, base, more)
    if added is None:
        own = own.withColumn(put, F.array_sort(F.concat(base, more)))
    else:
        extra = added.select(F.col("doc_id").alias(mark), F.col("key").alias(key), F.col("added").alias(hit))
        own = own.join(extra, F.col(f"`{row_id}`").eqNullSafe(F.col(mark)) & (F.xxhash64(t, F.lit(7)) == F.col(key)), "left")
        own = own.withColumn(put, F.array_sort(F.concat(F.col(base), all_added(F.col(hit), F.col(base), F.col(more)))))
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        over = x["start"] < acc["at"]
        gap = t.substr(acc["at"] + 1, x["start"] - acc["at"])
        return F.struct(
            F.when(over, F.greatest(acc["at"], x["end"])).otherwise(x["end"]).alias("at"),
            F.when(over, acc["out"]).otherwise(F.concat(acc["out"], F.array(gap, F.concat(F.lit("<"), x["kind"], F.lit(">"))))).alias("out"),
        )

    whole = F.aggregate(put, start, step, lambda acc: F.concat(F.array_join(acc["out"], ""), t.substr(acc["at"] + 1, F.length(t))))
    new = F.when(F.size(put) > 0, whole).otherwise(F.col(plain))
    return own.select(*[new.alias(c) if c == text else F.col(f"`{c}`") for c in names])
