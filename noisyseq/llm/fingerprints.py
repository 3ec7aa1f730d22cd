"""I-Match fingerprints, with DataFrame functions only.

Terms are lower-cased words. Those whose document frequency over the whole table
lies in a band make up the lexicon: common enough to be shared, rare enough to
tell documents apart. Randomised subsets of the lexicon, from an eighth of it down to
one in 512, are fixed by bits of the terms' hashes; a document's distinct
terms in each subset, sorted, give one hash. The hash of all its distinct
terms comes first, so equal texts have equal fingerprints and other texts differ
even without lexicon terms. Likeness is the share of subsets with equal hashes among
those where at least one of the two has terms; large subsets tell near copies apart,
small ones measure how much is shared, for short texts and long ones.

The band's lower end bounds the lexicon: terms in at least a share f of the documents
number at most (distinct terms a document on average) / f, whatever the table's
size. It is counted before it is broadcast; a larger one is joined by shuffle. A term is
in at least two documents, so tables of fewer than 2 / HIGH rows (100) have no lexicon: texts
are alike there only if all their terms are equal.

Null texts are empty. The text after the last is the first one's; a table of one row is
its own next. Rows that share a doc_id are ordered by their texts' hashes. An empty
table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from noisyseq.llm.common import sha256_hex, stored

#: Band of document frequencies, as shares of all documents.
LOW, HIGH = 0.001, 0.02
#: (n, k): k subsets that hold one in n of the lexicon's terms each.
SUBSETS = ((8, 8), (32, 16), (128, 20), (512, 20))
N_SUBSETS = sum(k for _, k in SUBSETS)
#: Terms that are broadcast at most.
MAX_BROADCAST_TERMS = 2_000_000
#: Rows that one sorted run holds about, and stretches of ids that are cut into runs each by itself.
RUN_ROWS, STRETCHES = 2048, 256
#: Runs of a stretch are numbered from its number times this.
RUNS = 1 << 40
#: What separates words: ASCII except letters and digits. Lower-casing is of A-Z only, as elsewhere.
SEPARATORS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
A_Z, a_z = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def term_hashes(text: Column) -> Column:
    """Hashes of a text's distinct terms."""
    words = F.split(F.translate(text, A_Z, a_z), SEPARATORS)
    return F.array_distinct(F.transform(F.filter(words, lambda w: w != ""), lambda w: F.xxhash64(w)))


def lexicon(docs: DataFrame, low: float = LOW, high: float = HIGH) -> DataFrame:
    """``term`` of the band, as a table."""
    spread = docs.select(F.explode(term_hashes(F.coalesce(F.col("text"), F.lit("")))).alias("term"))
    rows = docs.count()
    held = spread.groupBy("term").agg(F.count("*").alias("n"))
    return stored(held.where((F.col("n") >= max(2, low * rows)) & (F.col("n") <= high * rows)).select("term"), "lexicon")


def band_join(terms: DataFrame, words: DataFrame) -> DataFrame:
    """Keep rows of ``terms`` that the lexicon has."""
    known = F.broadcast(words) if words.count() <= MAX_BROADCAST_TERMS else words
    return terms.join(known, "term")


def subset_hashes(known: str) -> Column:
    """32-bit hash of each subset's sorted terms, of a column of sorted terms; 0 for a subset without any.

    One expression over a list of subsets, each with bits of the terms' hashes that no
    other size of subset uses.
    """
    specs = ", ".join(f"struct({5 + 11 * s} AS bits, {n} AS share, {which} AS which)" for s, (n, k) in enumerate(SUBSETS) for which in range(k))
    own = f"filter(coalesce({known}, CAST(array() AS ARRAY<BIGINT>)), t -> pmod(shiftright(t, s.bits), s.share) = s.which)"
    return F.expr(f"transform(transform(array({specs}), s -> {own}), x -> IF(size(x) > 0, hash(x), 0))")


def all_terms_hash(text: Column) -> Column:
    return F.xxhash64(F.sort_array(term_hashes(text)))


def fingerprint_text(everything: Column, subsets: Column) -> Column:
    """Hex digits: 16 of the hash of all terms, 8 of each subset's."""
    rest = F.transform(subsets, lambda h: F.lpad(F.hex(h.cast("long").bitwiseAND(F.lit(0xFFFFFFFF))), 8, "0"))
    return F.lower(F.concat(F.lpad(F.hex(everything), 16, "0"), F.array_join(rest, "")))


def likeness(all_a: Column, a: Column, all_b: Column, b: Column) -> Column:
    """Share of subsets with equal hashes, of those that either has; 1 if all terms are equal."""
    pairs = F.zip_with(a, b, lambda x, y: F.when((x == 0) & (y == 0), -1).when(x == y, 1).otherwise(0))
    used = F.size(F.filter(pairs, lambda v: v >= 0))
    same = F.size(F.filter(pairs, lambda v: v == 1))
    return F.when(all_a == all_b, F.lit(1.0)).when(used == 0, F.lit(0.0)).otherwise(same / used)


def stretch_of(doc_id: Column, bounds: list[int]) -> Column:
    return F.array_size(F.filter(F.array(*(F.lit(b).cast("long") for b in bounds)), lambda b: b <= doc_id)) if bounds else F.lit(0)


def in_runs(docs: DataFrame) -> DataFrame:
    """doc_id, text, ``tie`` and ``run``: runs follow each other in the order of doc_id, and a row's run depends on its id alone.

    Quantiles cut the ids into stretches of about as many rows; each is cut evenly into
    runs of about RUN_ROWS rows, in floating point, which keeps the order of ids
    however far apart they lie. So dense ids, hashes and ids with outliers give about
    as many runs. Rows without an id come first, in runs by their ties.
    """
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"))
    found = ids.agg(F.percentile_approx("doc_id", [i / STRETCHES for i in range(1, STRETCHES)], 10_000).alias("q")).first().q
    bounds = sorted(set(found or []))
    counts = ids.groupBy(F.when(F.col("doc_id").isNotNull(), stretch_of(F.col("doc_id"), bounds)).alias("stretch"))
    # a row for each stretch
    stretches = counts.agg(F.min("doc_id").cast("double").alias("low"), F.max("doc_id").cast("double").alias("high"), F.ceil(F.count("*") / RUN_ROWS).alias("runs"))
    texts = docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text")).withColumn("tie", F.xxhash64("text"))
    number = F.col("doc_id").cast("long")
    placed = texts.withColumn("stretch", F.when(number.isNotNull(), stretch_of(number, bounds))).alias("t").join(F.broadcast(stretches).alias("s"), F.col("t.stretch").eqNullSafe(F.col("s.stretch")))
    share = F.when(number.isNull(), F.col("tie").cast("double") / float(1 << 64) + 0.5).otherwise((number.cast("double") - F.col("low")) / F.greatest(F.col("high") - F.col("low"), F.lit(1.0)))
    inside = F.least(F.floor(share * F.col("runs")), F.col("runs") - 1).cast("long")
    return placed.select("doc_id", "text", "tie", (F.coalesce(F.col("t.stretch"), F.lit(-1)).cast("long") * RUNS + inside).alias("run"))


def followed(docs: DataFrame) -> DataFrame:
    """``in_runs`` with ``spot``, ``next_text``, ``next_run`` and ``next_spot`` in ascending order of doc_id, the last followed by the first."""
    rows = in_runs(docs)
    order = Window.partitionBy("run").orderBy("doc_id", "tie")
    rows = rows.withColumn("spot", F.row_number().over(order)).withColumn("after", F.lead("text").over(order))
    # the first text of each run follows the last of the run before it: one row for about RUN_ROWS texts
    heads = stored(rows.where("spot = 1").select("run", F.col("text").alias("head")), "heads")
    links = stored(next_runs(heads.select("run")), "links")
    linked = links.join(heads.withColumnRenamed("run", "then"), "then").select("run", "then", "head")
    ends = rows.join(linked, "run")
    inside = F.col("after").isNotNull()
    return ends.select(
        "doc_id",
        "text",
        "run",
        "spot",
        F.when(inside, F.col("after")).otherwise(F.col("head")).alias("next_text"),
        F.when(inside, F.col("run")).otherwise(F.col("then")).alias("next_run"),
        F.when(inside, F.col("spot") + 1).otherwise(F.lit(1)).alias("next_spot"),
    )


def next_runs(runs: DataFrame, fan: int = 4096) -> DataFrame:
    """run, ``then``: the next larger run that exists, the last followed by the least. Neighbours meet in blocks of ``fan`` runs."""
    narrow = runs.withColumn("block", F.floor(F.col("run") / fan))
    inside = narrow.withColumn("then", F.lead("run").over(Window.partitionBy("block").orderBy("run")))
    firsts = narrow.groupBy("block").agg(F.min("run").alias("first"))  # one row for fan * RUN_ROWS texts, one a stretch at least
    least = firsts.agg(F.min("first").alias("least"))
    ahead = firsts.select("block", F.lead("first").over(Window.orderBy("block")).alias("ahead"))
    whole = inside.join(ahead, "block").join(F.broadcast(least))  # the broadcast is one row
    return whole.select("run", F.coalesce("then", "ahead", "least").alias("then"))


def edited_text(text: Column, next_text: Column) -> Column:
    """The last half of the code points gives way to as many, or all, of the next text's first ones."""
    n = F.char_length(text)
    half = F.floor(n / 2).cast("int")
    return F.concat(F.substring(text, F.lit(1), n - half), F.substring(next_text, F.lit(1), half))


def fingerprints(docs: DataFrame, words: DataFrame | None = None) -> DataFrame:
    """doc_id, fingerprint, everything, subsets of every row."""
    words = lexicon(docs) if words is None else words
    text = F.col("text")
    keyed = docs.select("doc_id", F.coalesce(text, F.lit("")).alias("text")).withColumn("a", F.xxhash64("text")).withColumn("b", F.xxhash64(F.lit(1), "text"))
    spread = keyed.select("a", "b", F.explode(term_hashes(text)).alias("term"))
    found = band_join(spread, words).groupBy("a", "b").agg(F.sort_array(F.collect_set("term")).alias("known"))
    whole = keyed.select("doc_id", "a", "b", all_terms_hash(text).alias("everything")).join(found, ["a", "b"], "left")
    hashed = whole.select("doc_id", "everything", subset_hashes("known").alias("subsets"))
    return hashed.select("doc_id", fingerprint_text(F.col("everything"), F.col("subsets")).alias("fingerprint"), "everything", "subsets")


def edit_report(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text and its edited text, and their likeness to each other and to the next text's.

    Terms are looked up one to a row; only those of the lexicon come back together, sorted,
    beside the facts that need no lookup.
    """
    words = lexicon(docs)
    key = ["run", "spot"]
    rows = followed(docs).withColumn("edited", edited_text(F.col("text"), F.col("next_text")))
    facts = rows.select(
        *key,
        "doc_id",
        F.char_length("text").cast("long").alias("n_chars"),
        sha256_hex(F.col("edited")).alias("edited_sha256"),
        "next_run",
        "next_spot",
        all_terms_hash(F.col("text")).alias("all_own"),
        all_terms_hash(F.col("edited")).alias("all_edited"),
    )
    # a term that both texts hold is looked up and moved once
    terms = rows.select(*key, term_hashes(F.col("text")).alias("x"), term_hashes(F.col("edited")).alias("y"))
    kinds = (("x_only", F.array_except("x", "y")), ("y_only", F.array_except("y", "x")), ("shared", F.array_intersect("x", "y")))
    parts = F.explode(F.array(*(F.struct(F.lit(i).alias("kind"), part.alias("terms")) for i, (_, part) in enumerate(kinds))))
    spread = terms.select(*key, parts.alias("v")).select(*key, "v.kind", F.explode("v.terms").alias("term"))
    known = band_join(spread, words).groupBy(*key).agg(*(F.collect_set(F.when(F.col("kind") == i, F.col("term"))).alias(n) for i, (n, _) in enumerate(kinds)))
    known = known.select(*key, *(F.sort_array(F.concat(n, "shared")).alias(a) for n, a in (("x_only", "own"), ("y_only", "new"))))
    joined = facts.join(known, key, "left")
    hashed = stored(
        joined.select(*facts.columns, subset_hashes("own").alias("own"), subset_hashes("new").alias("new")),
        "fingerprints",
    )
    after = hashed.select(F.col("run").alias("next_run"), F.col("spot").alias("next_spot"), F.col("all_own").alias("all_after"), F.col("own").alias("after"))
    return hashed.join(after, ["next_run", "next_spot"]).select(
        "doc_id",
        "n_chars",
        "edited_sha256",
        fingerprint_text(F.col("all_own"), F.col("own")).alias("fingerprint"),
        fingerprint_text(F.col("all_edited"), F.col("new")).alias("edited_fingerprint"),
        likeness(F.col("all_own"), F.col("own"), F.col("all_edited"), F.col("new")).alias("near_edited"),
        likeness(F.col("all_own"), F.col("own"), F.col("all_after"), F.col("after")).alias("near_next"),
    )


def op6_imatch(docs: DataFrame) -> DataFrame:
    return edit_report(docs)
