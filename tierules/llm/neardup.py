"""Near-duplicate documents by bottom-k sketches of one hash function, verified on full shingle sets.

A document's set holds the hashes of its distinct five-word shingles. Documents with equal sets form one class and
go on as one. A class keeps the k smallest hashes of its set (its sketch). Inverted lists of the retained values
give the candidates; sketches of the union estimate the similarity; the full sets decide.

Lists. Two sets of similarity 0.75 share far more than half of their sketches, so in any order common to all they
share a value among the first half plus one. The order puts rare values first: a passage or line that very many
documents have stays out of the lists unless it makes up about half of a document.

Long lists (large groups of near copies) never give all their pairs. First each list links its members to three
leaders, those with the smallest share of shingles of their own; short lists give all pairs. Verified links form
components, and members of one component need no further link. What may be missing are links between members of long
lists in different components. For these the full sets are put in rare-first order, and a pair is tried only where a
common shingle stands early enough in both for their sizes (an exact prefix filter), and only if one of the two is
outside of the largest component that holds the shingle. Components come out as if every pair had been tested.

Texts are read by Python only to be hashed, a few hundred KB at a time; sketches, lists, estimates and intersections
are expressions over arrays. Hot values and hubs meet their partner row in joins that Spark may split, and are
counted before they are shuffled. Intermediate tables go once nothing reads them.

Misses: with k = 64 a pair at the threshold shares fewer than 33 sketch values with a chance under 1e-4 in the worst
case (one set inside the other), and the estimate rejects it with a chance under 1e-8.

Defined results: null and empty texts have empty sets, are linked with nothing and keep themselves. Fewer than five
words form one shingle. Repeated rows share a class; rows without doc_id take no part in find(), get no component and
are not kept; deduplicate() numbers rows itself where ids are null or repeated, so there they count like any other.
Extra columns pass by. An empty table gives an empty table.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierules.llm.common import Tables, arrow_rows
from tierules.llm.wordhash import SPACED, byte_groups, mix, words

SHINGLE = 5
SKETCH = 64
PREFIX = 33
SHORT_LIST = 12
LEADERS = 3
#: least share of the union sketch that both hold; at a similarity of 0.75 the mean is 48 of 64
LEAST_ESTIMATE = 24 / 64
#: rows an Arrow batch of texts
BATCH_ROWS = 1000


def shingle_sets(texts: list[bytes], n: int = SHINGLE) -> list[np.ndarray]:
    """Sorted distinct hashes of the shingles of each text."""
    w = words(texts, SPACED)
    at, h = w.windows(n)
    h = h.view(np.int64)
    cut = np.searchsorted(at, w.first)
    out = []
    for k in range(len(texts)):
        a, b = int(w.first[k]), int(w.first[k + 1])
        if b == a:
            out.append(np.zeros(0, np.int64))
        elif b - a < n:
            # the whole sequence is one shingle; its length is part of the hash
            out.append(words([texts[k]], SPACED).windows(b - a)[1].view(np.int64))
        else:
            out.append(np.unique(h[cut[k] : cut[k + 1]]))
    return out


def fingerprint(s: np.ndarray) -> int:
    """64 bits of a set, the same in any order of its members."""
    u = s.view(np.uint64)
    with np.errstate(over="ignore"):
        return int(mix(mix(u).sum(dtype=np.uint64, keepdims=True) ^ mix(np.array([len(u)], np.uint64)) ^ np.bitwise_xor.reduce(mix(u + np.uint64(0x5851F42D4C957F2D)), keepdims=True))[0].view(np.int64))


SKETCHES = "doc_id long, n_shingles long, cls long, sketch array<long>"


def _lists(arrays: list[np.ndarray]) -> pa.ListArray:
    ends = np.zeros(len(arrays) + 1, np.int32)
    np.cumsum([len(a) for a in arrays], out=ends[1:])
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(arrays) if arrays else np.zeros(0, np.int64)))


def sketches(docs: DataFrame, n: int = SHINGLE, k: int = SKETCH) -> DataFrame:
    """Per row: set size, class (fingerprint of the set) and sketch."""

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            for first, group in byte_groups(part.column(1)):
                sizes, classes, kept = [], [], []
                for s in shingle_sets(group, n):
                    sizes.append(len(s))
                    classes.append(fingerprint(s) if len(s) else None)
                    kept.append(s[:k].copy())
                columns = [part.column(0).slice(first, len(group)), pa.array(sizes, pa.int64()), pa.array(classes, pa.int64()), _lists(kept)]
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "n_shingles", "cls", "sketch"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, SKETCHES)


def full_sets(docs: DataFrame, wanted: DataFrame, repeated: bool, n: int = SHINGLE) -> DataFrame:
    """(cls, long, set) of the wanted classes (cls, doc_id, long), from the texts of their representatives."""

    def sets(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            for first, group in byte_groups(part.column(2)):
                classes = part.column(0).slice(first, len(group)).to_pylist()
                made = shingle_sets(group, n)
                # a doc_id with several texts joins more than once; only the class's own text counts
                own = [i for i, (c, s) in enumerate(zip(classes, made)) if len(s) and fingerprint(s) == c]
                long = part.column(1).slice(first, len(group)).take(pa.array(own, pa.int64()))
                yield pa.RecordBatch.from_arrays([pa.array([classes[i] for i in own], pa.int64()), long, _lists([made[i] for i in own])], ["cls", "long", "set"])

    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(wanted, "doc_id").select("cls", "long", "text")
    out = texts.mapInArrow(sets, "cls long, long boolean, set array<long>")
    return out.dropDuplicates(["cls"]) if repeated else out


def inverted_lists(classes: DataFrame, prefix_of: int = PREFIX) -> DataFrame:
    """(value, cls, n): the values of each class's sketch that stand first by (number of classes, value).

    Values of one class only are first of all and need no list; they only shorten the rest.
    """
    values = classes.select("cls", "n_shingles", F.least(F.col("n_shingles"), F.lit(SKETCH)).alias("held"), F.explode("sketch").alias("value"))
    shared = values.groupBy("value").agg(F.count("*").alias("lists")).where(F.col("lists") > 1)
    first = F.expr(f"cast(ceil((held * {prefix_of}) / {SKETCH}D) as int)")
    per_class = (
        values.join(shared, "value")
        .groupBy("cls", "n_shingles", "held")
        .agg(F.sort_array(F.collect_list(F.struct("lists", "value"))).alias("shared"))
        .withColumn("room", F.least(F.size("shared"), first - (F.col("held") - F.size("shared")).cast("int")))
        .where(F.col("room") > 0)
    )
    return per_class.select(F.explode(F.slice("shared", F.lit(1), F.col("room"))).alias("s"), "cls", "n_shingles").select(F.col("s.value").alias("value"), "cls", F.col("n_shingles").alias("n"))


def _ordered(pairs: DataFrame) -> DataFrame:
    a, b = F.col("x"), F.col("y")
    return pairs.where(a != b).select(F.least(a, b).alias("a"), F.greatest(a, b).alias("b")).distinct()


def _sizes_may_link(n, m):
    """Sets of n and m can reach 0.75 only if the smaller has three quarters of the larger."""
    return F.least(n, m) * 4 >= F.greatest(n, m) * 3


def with_lengths(lists: DataFrame) -> DataFrame:
    return lists.join(lists.groupBy("value").agg(F.count("*").alias("length")).where(F.col("length") > 1), "value")


def short_candidates(lists: DataFrame) -> DataFrame:
    """All pairs of short lists."""
    short = lists.where(F.col("length") <= SHORT_LIST).select("value", "cls", "n")
    left, right = short.select("value", F.col("cls").alias("x"), F.col("n").alias("nx")), short.select("value", F.col("cls").alias("y"), F.col("n").alias("ny"))
    return _ordered(left.join(right, "value").where((F.col("x") < F.col("y")) & _sizes_may_link(F.col("nx"), F.col("ny"))).select("x", "y"))


def full_prefixes(sets: DataFrame) -> DataFrame:
    """(cls, n, own, prefix) for the members of long lists.

    own is the number of shingles that no other member has. prefix holds (shingle, pos) of the shared shingles that
    stand among the first n - ceil(3n / 4) + 1 by (number of members, shingle); own ones come first of all.
    """
    known = sets.where("long")
    spread = known.select("cls", F.explode("set").alias("shingle"))
    held = spread.groupBy("shingle").agg(F.count("*").alias("holders")).where(F.col("holders") > 1)
    ordered = spread.join(held, "shingle").groupBy("cls").agg(F.sort_array(F.collect_list(F.struct("holders", "shingle"))).alias("shared"))
    sized = known.select("cls", F.size("set").alias("n")).join(ordered, "cls", "left").withColumn("own", F.col("n") - F.coalesce(F.size("shared"), F.lit(0)))
    room = F.expr("cast(n - ceil(n * 3 / 4) + 1 as int)") - F.col("own")
    prefix = F.when(room > 0, F.transform(F.slice("shared", F.lit(1), room), lambda s, i: F.struct(s["shingle"].alias("shingle"), (F.col("own") + i).alias("pos"))))
    return sized.select("cls", "n", "own", prefix.alias("prefix"))


def star_candidates(lists: DataFrame, prefixes: DataFrame) -> DataFrame:
    """Each member of a long list with three leaders.

    At best all shingles but its own are common: a member with more than a quarter of its own links with nobody.
    """
    able = prefixes.where(F.col("own") * 4 <= F.col("n")).select("cls", "n", "own")
    long = lists.where(F.col("length") > SHORT_LIST).select("value", "cls").join(able, "cls")
    orders = [F.struct(F.col("own") / F.col("n"), F.xxhash64(F.col("cls"), F.lit(i))) for i in range(LEADERS)]
    leaders = long.groupBy("value").agg(*[F.min_by(F.struct("cls", "n"), o).alias(f"leader{i}") for i, o in enumerate(orders)])
    led = long.join(leaders, "value").select("cls", "n", F.explode(F.array(*[F.col(f"leader{i}") for i in range(LEADERS)])).alias("leader"))
    return _ordered(led.where(_sizes_may_link(F.col("n"), F.col("leader.n"))).select(F.col("cls").alias("x"), F.col("leader.cls").alias("y")))


def further_candidates(prefixes: DataFrame, labels: DataFrame, tables: Tables) -> DataFrame:
    """Pairs of long-list members across components that share a shingle inside of both prefixes for their sizes.

    7 * common >= 3 * (nx + ny), so a common shingle stands at position n - common or before in both. If it stood
    behind a seventh of both sets, each would have to be smaller than the other: one of the two is always early.
    """
    named = prefixes.join(labels.withColumnRenamed("node", "cls"), "cls", "left").withColumn("comp", F.coalesce("label", "cls"))
    entries = tables.keep(named.select("cls", "n", "comp", F.explode("prefix").alias("p")).select(F.col("p.shingle").alias("value"), F.col("p.pos").alias("pos"), "cls", "n", "comp"), "entries")
    sizes = entries.groupBy("value", "comp").agg(F.count("*").alias("size"))
    largest = sizes.groupBy("value").agg(F.max_by("comp", F.struct("size", "comp")).alias("main"), F.count("*").alias("comps")).where(F.col("comps") > 1)
    flags = ((F.col("comp") == F.col("main")).alias("inside"), (F.col("pos") * 7 <= F.col("n")).alias("early"))
    open_lists = tables.keep(entries.join(largest, "value").select("value", "cls", "n", "pos", "comp", *flags), "lists")

    def side(k: str, which) -> DataFrame:
        return open_lists.where(which).select("value", *[F.col(c).alias(f"{c}_{k}") for c in ("cls", "n", "pos", "comp", "inside", "early")])

    def bound(k: str):
        return (F.col(f"n_{k}") - F.col(f"pos_{k}")) * 7 >= (F.col("n_x") + F.col("n_y")) * 3

    def meet(which_x, which_y, once) -> DataFrame:
        both = side("x", ~F.col("inside") & which_x).join(side("y", which_y), "value")
        fits = (F.col("comp_x") != F.col("comp_y")) & once & bound("x") & bound("y") & _sizes_may_link(F.col("n_x"), F.col("n_y"))
        return both.where(fits).select(F.col("cls_x").alias("x"), F.col("cls_y").alias("y"))

    early, once = F.col("early"), F.col("inside_y") | ~F.col("early_y") | (F.col("cls_x") < F.col("cls_y"))
    return _ordered(meet(early, F.lit(True), once).unionByName(meet(~early, early, F.col("inside_y"))))


def estimate(pairs: DataFrame, classes: DataFrame, least: float = LEAST_ESTIMATE) -> DataFrame:
    """Pairs whose union sketch holds enough values of both."""
    side = classes.select("cls", "sketch")
    both = pairs.join(side.withColumnsRenamed({"cls": "a", "sketch": "sa"}), "a").join(side.withColumnsRenamed({"cls": "b", "sketch": "sb"}), "b")
    union = both.select("a", "b", F.sort_array(F.array_union("sa", "sb")).alias("union"), F.array_intersect("sa", "sb").alias("common"))
    size = F.least(F.lit(SKETCH), F.size("union"))
    return union.where(F.size(F.filter("common", lambda v: v <= F.element_at("union", size))) >= size * least).select("a", "b")


def verify(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Pairs with 100 * intersection >= 75 * union on the full sets, which is 7 * intersection >= 3 * (sum of sizes)."""
    side = sets.select("cls", "set")
    both = pairs.join(side.withColumnsRenamed({"cls": "a", "set": "sa"}), "a").join(side.withColumnsRenamed({"cls": "b", "set": "sb"}), "b")
    return both.where(F.size(F.array_intersect("sa", "sb")) * 7 >= (F.size("sa") + F.size("sb")) * 3).select("a", "b")


def components(edges: DataFrame, tables: Tables) -> DataFrame:
    """(node, label) of every node on an edge; label is the smallest node of its component.

    Least labels pass over edges (a minimum combines before the shuffle, so hubs are harmless) and then jump to the
    label of the label. Each round is a table in the shared folder; their number grows with the logarithm of the
    longest chain.
    """
    both = tables.keep(edges.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(edges.select(F.col("b").alias("u"), F.col("a").alias("v"))), "edges")
    labels = held = tables.keep(both.groupBy(F.col("u").alias("node")).agg(F.least(F.min("v"), F.col("u")).alias("label")), "labels")
    while True:
        heard = both.join(labels.select(F.col("node").alias("u"), "label"), "u").groupBy(F.col("v").alias("node")).agg(F.min("label").alias("heard"))
        step = tables.keep(labels.join(heard, "node").select("node", F.col("label").alias("was"), F.least("label", "heard").alias("label")), "labels")
        jump = step.select(F.col("node").alias("label"), F.col("label").alias("beyond"))
        after = tables.keep(step.join(jump, "label").select("node", "was", F.least("label", "beyond").alias("label")), "labels")
        done = after.where(F.col("was") != F.col("label")).limit(1).count() == 0
        tables.drop(step, held)
        labels, held = after.select("node", "label"), after
        if done:
            tables.drop(both)
            return labels


def _ids_repeat(docs: DataFrame) -> bool:
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id")).where(F.col("doc_id").isNotNull())
    return ids.groupBy("doc_id").count().where(F.col("count") > 1).limit(1).count() > 0


def find(docs: DataFrame, n: int = SHINGLE) -> DataFrame:
    """One row per row of docs: doc_id, n_shingles, component_id (smallest doc_id reachable) and kept."""
    tables = Tables(docs.sparkSession)
    with arrow_rows(docs.sparkSession, BATCH_ROWS):
        rows = tables.keep(sketches(docs, n), "sketches")
        per_class = tables.keep(class_components(docs, rows, tables, n), "components")
    tables.drop_all_but(rows, per_class)
    out = rows.select("doc_id", "n_shingles", "cls").join(per_class, "cls", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(False)))


def class_components(docs: DataFrame, rows: DataFrame, tables: Tables, n: int = SHINGLE) -> DataFrame:
    """(cls, component) of every class among rows, the sketches of docs."""
    live = rows.where(F.col("cls").isNotNull() & F.col("doc_id").isNotNull())
    classes = tables.keep(live.groupBy("cls").agg(F.min("doc_id").alias("first_doc"), F.min("n_shingles").alias("n_shingles"), F.min("sketch").alias("sketch")), "classes")
    reps = classes.select("cls", F.col("first_doc").alias("doc_id"))
    some = tables.keep(inverted_lists(classes), "values")
    lists = tables.keep(with_lengths(some), "lists")
    tables.drop(some)
    short = tables.keep(short_candidates(lists), "pairs")
    likely = tables.keep(estimate(short, classes), "pairs")
    members = lists.where(F.col("length") > SHORT_LIST).select("cls", F.lit(True).alias("long"))
    wanted = members.unionByName(likely.select(F.explode(F.array("a", "b")).alias("cls"), F.lit(False).alias("long"))).groupBy("cls").agg(F.max("long").alias("long"))
    sets = tables.keep(full_sets(docs, wanted.join(reps, "cls"), _ids_repeat(rows), n), "sets")
    prefixes = tables.keep(full_prefixes(sets), "prefixes")
    stars = tables.keep(star_candidates(lists, prefixes).join(short, ["a", "b"], "left_anti"), "pairs")
    tables.drop(lists)
    likely_stars = tables.keep(estimate(stars, classes), "pairs")
    links = tables.keep(verify(likely.unionByName(likely_stars), sets), "links")
    labels = components(links, tables)
    more = further_candidates(prefixes, labels, tables).join(short.unionByName(stars), ["a", "b"], "left_anti")
    more = tables.keep(estimate(tables.keep(more, "pairs"), classes), "pairs")
    if more.limit(1).count():
        found = tables.keep(verify(more, sets), "links")
        if found.limit(1).count():
            labels = components(found.unionByName(labels.where(F.col("node") != F.col("label")).select(F.col("label").alias("a"), F.col("node").alias("b"))), tables)
    named = classes.join(labels.withColumnRenamed("node", "cls"), "cls", "left").select("cls", "first_doc", F.coalesce("label", "cls").alias("label"))
    least = named.groupBy("label").agg(F.min("first_doc").alias("component"))
    return named.join(least, "label").select("cls", "component")


def deduplicate(docs: DataFrame, n: int = SHINGLE) -> DataFrame:
    """docs with one document of each group: the one with the smallest doc_id, a null last.

    Where ids are null or repeated, rows get numbers of their own, so that each row is judged by its own text; of
    rows without words only those of one id are copies of each other.
    """
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"))
    if not ids.where(F.col("doc_id").isNull()).limit(1).count() and not _ids_repeat(docs):
        kept = find(docs, n).where("kept").select(F.col("doc_id").alias("_kept_id"))
        return docs.join(kept, F.col("doc_id").cast("long") == F.col("_kept_id"), "left_semi")
    number = "_row"
    while number in docs.columns:
        number += "_"
    numbered = Tables(docs.sparkSession).keep(docs.withColumn(number, F.monotonically_increasing_id()), "numbered")
    found = find(numbered.select(F.col(number).alias("doc_id"), "text"), n).select(F.col("doc_id").alias("_found"), "component_id", "n_shingles")
    id_of = numbered.select(F.col(number).alias("_found"), F.col("doc_id").cast("long").alias("_id"))
    wordless = (F.col("n_shingles") == 0) & F.col("_id").isNotNull()
    group = (F.when(wordless, F.col("_id")).alias("of_id"), F.when(~wordless, F.col("component_id")).alias("of_component"))
    first = found.join(id_of, "_found").groupBy(*group).agg(F.min(F.struct(F.col("_id").isNull().alias("none"), F.col("_id").alias("id"), F.col("_found").alias("row"))).alias("first"))
    return numbered.join(first.select(F.col("first.row").alias("_found")), F.col(number) == F.col("_found"), "left_semi").drop(number)
