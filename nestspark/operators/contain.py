"""Containment joins of query batches with a collection of nested sets.

All queries of a batch go through one plan: a query's number and its sets' numbers are columns.
Candidates for each query set are found by counting shared atoms (relational division over the
postings); structure is checked level by level. Upwards collects, downwards prunes first and
collects then. All structural joins are inside a record.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nestspark.functions.session import cut
from nestspark.operators import matching
from nestspark.operators.index import MOST_LITERALS, SetIndex
from nestspark.operators.query import QueryBatch

#: Batches deeper than this are evaluated step by step: each level's frames are written, so that the plan
#: does not hold each upper level again for each lower one, nor the driver the broadcasts of all levels at once.
DEEP = 2
#: So many pairs of different leaf sets are broadcast.
MOST_PAIRS = 100_000
NODE = ["qid", "qn", "rec_id", "pre"]


def checked(**o) -> None:
    if o["join_type"] not in ("subset", "equality", "superset", "overlap"):
        raise ValueError(f"unknown join type {o['join_type']}")
    if o["embedding"] not in ("hom", "iso", "homeo"):
        raise ValueError(f"unknown embedding {o['embedding']}")
    if o["branching"] == "heads" and o["algorithm"] != "top_down":
        raise ValueError("heads is a way of the top-down algorithm")
    if o["leaf_axis"] == "descendant" and o["embedding"] != "homeo":
        raise ValueError("leaves may lie deeper under homeo only")
    if o["eps"] < 1:
        raise ValueError("eps is 1 at least")


def candidates(batch: QueryBatch, index: SetIndex, join_type: str = "subset", eps: int = 1, min_fraction: float | None = None, leaf_axis: str = "child", postings: DataFrame | None = None, survivors: DataFrame | None = None, strategy: str = "all", with_path: bool = True, at: str | None = None) -> DataFrame:
    """(qid, qn, rec_id, pre, ...) of all sets that satisfy a query set's own atoms.

    ``at``: sets lie as deep as their query set (``same``), or the root is the root and others lie so deep at least (``below``).
    Others are left out before anything is counted.

    ``survivors`` (qid, rec_id) are what a filter left: postings of other records are not read into any join.
    """
    lists, nodes = index.asked_by(batch) if postings is None else postings, index.nodes
    if survivors is not None:
        passed = survivors.select("rec_id").distinct()
        lists, nodes = (df.join(passed, "rec_id", "left_semi") for df in (lists, nodes))
    fits = {None: F.lit(True), "same": F.col("depth") == F.col("q_depth"), "below": F.when(F.col("qn") > 0, F.col("depth") >= F.col("q_depth")).otherwise(F.col("depth") == 0)}[at]
    asked = batch.nodes.select("qid", "qn", "q_leaves", F.col("depth").alias("q_depth"))
    atoms = batch.atoms.join(batch.hint(asked.drop("q_leaves")), ["qid", "qn"]) if at else batch.atoms
    own = ["qid", "qn", "rec_id", "pre", "parent_pre", "last", "depth", *["path"] * with_path, "n_leaves", "n_children"]
    if strategy == "leaf_sets":
        if join_type != "subset" or min_fraction is not None or leaf_axis != "child":
            raise ValueError("leaf sets are for the subset join of whole sets")
        rows = _by_leaf_sets(batch, nodes).filter(fits).select(*own)
        if survivors is not None:
            rows = rows.join(survivors, ["qid", "rec_id"], "left_semi")
        return _kept(rows)
    if strategy == "all" and postings is None and _in_rows(batch, index, join_type, min_fraction, leaf_axis):
        rows = _by_rarest_atom(batch, nodes, join_type).filter(fits).select(*own)
        if survivors is not None:
            rows = rows.join(survivors, ["qid", "rec_id"], "left_semi")
        if batch.bare:
            free = nodes if join_type == "subset" else nodes.filter("n_leaves = 0")
            rows = rows.unionAll(_free(batch, free, asked.filter("q_leaves = 0"), fits, survivors, own))
        return _kept(rows)
    hits = lists.join(batch.hint(atoms), "atom") if strategy != "rarest_first" else _rarest_first(batch, index, lists, atoms)
    if survivors is not None:
        hits = hits.join(survivors, ["qid", "rec_id"], "left_semi")
    if leaf_axis == "descendant":
        held = hits.select("qid", "qn", *["q_depth"] * bool(at), "rec_id", "atom", F.posexplode(F.concat("path", F.array("pre"))).alias("depth", "pre")).filter(fits)
        counted = held.groupBy("qid", "qn", "rec_id", "pre").agg(F.countDistinct("atom").alias("n"))
        places = nodes.filter("depth = 0") if at and not batch.depth else nodes
        counted = counted.join(places.select("rec_id", *own[3:]), ["rec_id", "pre"])
    else:
        counted = hits.filter(fits).groupBy(*own).agg(F.count(F.lit(1)).alias("n"))
    rows = counted.join(batch.hint(asked.drop("q_depth")), ["qid", "qn"]).filter(_covers(F.col("n"), join_type, eps, min_fraction))
    rows = rows.select(*own)
    # Sets that can match with no atom in common are in no list: they come from the nodes.
    if (join_type == "overlap" and min_fraction is None) or not (batch.bare or join_type == "superset"):
        return _kept(rows)
    free = nodes if join_type == "subset" or min_fraction is not None else nodes.filter("n_leaves = 0")
    bare = asked.filter("q_leaves = 0") if join_type != "superset" else asked
    return _kept(rows.unionAll(_free(batch, free, bare, fits, survivors, own)))


def _free(batch: QueryBatch, nodes: DataFrame, asked: DataFrame, fits: Column, survivors: DataFrame | None, own: list[str]) -> DataFrame:
    """All pairs of sets and query sets that ``fits`` lets through."""
    free = nodes.select("rec_id", *own[3:]).crossJoin(batch.hint(asked.select("qid", "qn", "q_depth"))).filter(fits)
    if survivors is not None:
        free = free.join(survivors, ["qid", "rec_id"], "left_semi")
    return free.select(*own)


def _in_rows(batch: QueryBatch, index: SetIndex, join_type: str, min_fraction: float | None, leaf_axis: str) -> bool:
    """Whether a set's own row tells whether it holds a query set: where lists are read out of the nodes all its atoms are at hand."""
    return batch.small and not index.stored and join_type in ("subset", "equality") and min_fraction is None and leaf_axis == "child"


def _by_rarest_atom(batch: QueryBatch, nodes: DataFrame, join_type: str) -> DataFrame:
    """Candidates from the list of each query set's rarest atom alone; its other atoms are looked for in the row that was found.

    Nothing but the counts of the batch's atoms is shuffled, however long the lists of its common ones are."""
    from pyspark.sql import Window

    known = sorted({a for v in (batch.values or {}).values() for s in v.walk() for a in s.leaves})
    leaves = F.array_intersect("leaves", F.array(*map(F.lit, known))) if 0 < len(known) <= MOST_LITERALS else F.col("leaves")
    counts = nodes.select(F.explode(leaves).alias("atom")).join(batch.hint(batch.atoms.select("atom").distinct()), "atom").groupBy("atom").agg(F.count(F.lit(1)).alias("n_postings"))
    order = Window.partitionBy("qid", "qn").orderBy("n_postings", "atom")
    # An atom without a list comes first: nothing holds its set.
    seeds = batch.atoms.join(counts, "atom", "left").withColumn("nth", F.row_number().over(order)).filter("nth = 1").select("qid", "qn", "atom")
    sets = batch.atoms.groupBy("qid", "qn").agg(F.collect_list("atom").alias("q_set"))
    seeds = seeds.join(sets, ["qid", "qn"]).join(batch.nodes.select("qid", "qn", "q_leaves", F.col("depth").alias("q_depth")), ["qid", "qn"])
    rows = nodes.select("*", F.explode(leaves).alias("atom")).join(batch.hint(seeds), "atom")
    rows = rows.filter("q_leaves = n_leaves" if join_type == "equality" else "q_leaves <= n_leaves")
    return rows.filter(F.size(F.array_except("q_set", "leaves")) == 0)


def _kept(rows: DataFrame) -> DataFrame:
    path = [c for c in rows.columns if c == "path"]
    return rows.select("qid", "qn", "rec_id", "pre", "parent_pre", "last", F.col("depth").alias("depth_s"), *path, F.col("n_children").alias("s_children"))


def _covers(n: Column, join_type: str, eps: int, fraction: float | None) -> Column:
    q, s = F.col("q_leaves"), F.col("n_leaves")
    if fraction is not None:
        return n >= F.ceil(F.lit(fraction) * q)
    return {"subset": n == q, "equality": (n == q) & (n == s), "superset": n == s, "overlap": n >= eps}[join_type]


def _rarest_first(batch: QueryBatch, index: SetIndex, lists: DataFrame, atoms: DataFrame) -> DataFrame:
    """Postings of a query set's other atoms only in records that hold its rarest one."""
    from pyspark.sql import Window

    counts = lists.join(batch.hint(atoms.select("atom").distinct()), "atom", "left_semi").groupBy("atom").agg(F.count(F.lit(1)).alias("n_postings"))
    order = Window.partitionBy("qid", "qn").orderBy("n_postings", "atom")
    seeds = atoms.join(counts, "atom", "left").withColumn("nth", F.row_number().over(order)).filter("nth = 1").select("qid", "qn", "atom")
    records = lists.join(batch.hint(seeds), "atom").select("qid", "qn", "rec_id").distinct()
    return lists.join(batch.hint(atoms), "atom").join(records, ["qid", "qn", "rec_id"], "left_semi")


def _by_leaf_sets(batch: QueryBatch, nodes: DataFrame) -> DataFrame:
    """The same candidates by way of different leaf sets: which of the queries' are in which of the data's is found once for
    each pair of them, then sets are looked up by equality. For collections whose sets repeat few combinations of atoms."""
    key = lambda c: F.md5(F.array_join(c, "\x1f").cast("binary"))
    s = nodes.withColumn("s_key", key("leaves"))
    q = batch.nodes.select("qid", "qn", F.col("depth").alias("q_depth")).join(batch.atoms.groupBy("qid", "qn").agg(F.array_sort(F.collect_set("atom")).alias("q_set")), ["qid", "qn"], "left")
    q = q.withColumn("q_set", F.coalesce("q_set", F.array().cast("array<string>"))).withColumn("q_key", key("q_set"))
    asked = q.select("q_key", "q_set").distinct()
    held = s.select("s_key", "leaves").distinct()
    some = asked.select("q_key", F.size("q_set").alias("q_leaves"), F.explode("q_set").alias("atom"))
    pairs = some.join(held.select("s_key", F.explode("leaves").alias("atom")), "atom").groupBy("q_key", "q_leaves", "s_key").agg(F.count(F.lit(1)).alias("n"))
    pairs = pairs.filter("n = q_leaves").select("q_key", "s_key")
    if batch.bare:  # a set without atoms is in all
        pairs = pairs.unionAll(asked.filter(F.size("q_set") == 0).select("q_key").crossJoin(held.select("s_key")))
    if batch.small:
        pairs = cut(pairs)
        if pairs.count() <= MOST_PAIRS:  # then the data's sets stay where they are
            return F.broadcast(q.select("qid", "qn", "q_depth", "q_key").join(F.broadcast(pairs), "q_key")).join(s, "s_key")
    return batch.hint(q.select("qid", "qn", "q_depth", "q_key")).join(pairs, "q_key").join(s, "s_key")


def _own(leaves: str) -> Column:
    """A leaf set in short."""
    return F.unhex(F.md5(F.array_join(leaves, "\x1f").cast("binary")))


def _chained(sets: DataFrame, deep: int) -> list[DataFrame]:
    """Rows (id, n, up, depth, own, ...) by level, with ``chain`` for the leaf sets from the root down to each set: equal ones are
    equal level by level. ``above`` is the parent's chain, ``own`` the set's own leaves in short."""
    levels = [sets.filter("depth = 0").withColumn("above", F.lit(b"")).withColumn("chain", F.unhex(F.md5("own")))]
    for depth in range(1, deep + 1):
        up = levels[-1].select("id", F.col("n").alias("up"), F.col("chain").alias("above"))
        rows = sets.filter(F.col("depth") == depth).join(up, ["id", "up"])
        levels.append(rows.withColumn("chain", F.unhex(F.md5(F.concat("above", "own")))))
    return levels


def _by_chains(batch: QueryBatch, nodes: DataFrame) -> DataFrame:
    """Answers (qid, rec_id, pre) of a table of queries by different chains of leaf sets, from the root down.

    Which chains of the queries' are in which of the data's is found downwards, once for each pair of different ones. Only the
    queries' sets without children are then looked up in the data, so a root that many records could match is paired with those
    alone in which a set below it is found, too. Matches are collected upwards as ever. Leaves do not travel with the sets, but
    in short.
    """
    asked = batch.sets.select(F.col("qid").alias("id"), F.col("qn").alias("n"), F.col("parent_qn").alias("up"), "depth", F.col("q_set").alias("leaves"), "q_children", _own("q_set").alias("own"))
    held = nodes.select(F.col("rec_id").alias("id"), F.col("pre").alias("n"), F.col("parent_pre").alias("up"), "depth", "leaves", _own("leaves").alias("own"))
    q, s = _chained(asked.drop("leaves"), batch.depth), _chained(held.drop("leaves"), batch.depth)
    pairs, chains = None, []
    for depth, (own, other) in enumerate(zip(q, s)):
        sets = asked.filter(F.col("depth") == depth).select("own", "leaves").distinct()
        theirs = held.filter(F.col("depth") == depth).select(F.col("own").alias("s_own"), "leaves").distinct()
        some = sets.select("own", F.size("leaves").alias("q_leaves"), F.explode("leaves").alias("atom"))
        in_ = some.join(theirs.select("s_own", F.explode("leaves").alias("atom")), "atom").groupBy("own", "q_leaves", "s_own").agg(F.count(F.lit(1)).alias("n"))
        in_ = in_.filter("n = q_leaves").select("own", "s_own")
        if batch.bare:  # a set without atoms is in all
            in_ = in_.unionAll(sets.filter(F.size("leaves") == 0).select("own").crossJoin(theirs.select("s_own")))
        mine, theirs = own.select("above", "own", "chain").distinct(), other.select(F.col("above").alias("s_above"), F.col("own").alias("s_own"), F.col("chain").alias("s_chain")).distinct()
        if pairs is None:
            found = mine.join(in_, "own").join(theirs, "s_own")
        else:
            up = pairs.select(F.col("chain").alias("above"), F.col("s_chain").alias("s_above"))
            found = mine.join(up, "above").join(in_, "own").join(theirs, ["s_above", "s_own"])
        pairs = cut(found.select("chain", "s_chain"), release=True)
        chains.append(pairs)
    below = None
    for depth in range(batch.depth, -1, -1):
        mine = q[depth].select(F.col("id").alias("qid"), F.col("n").alias("qn"), F.col("up").alias("parent_qn"), "q_children", "chain")
        places = s[depth].select(F.col("id").alias("rec_id"), F.col("n").alias("pre"), F.col("up").alias("parent_pre"), F.col("chain").alias("s_chain"))
        kept = ["qid", "qn", "parent_qn", "rec_id", "pre", "parent_pre"]
        level = mine.filter("q_children = 0").join(chains[depth], "chain").join(places, "s_chain").select(*kept)
        if below is not None:
            # What is above a match matches by its own leaves: the chains say so.
            images = below.select("qid", F.col("parent_qn").alias("qn"), "rec_id", F.col("parent_pre").alias("pre"), F.col("qn").alias("of"))
            found = images.groupBy(*NODE).agg(F.countDistinct("of").alias("have"))
            found = found.join(mine, ["qid", "qn"]).filter("have = q_children")
            found = found.join(places, ["rec_id", "pre"]) if depth else found.withColumn("parent_pre", F.lit(-1))
            level = level.unionAll(found.select(*kept))
        below = cut(level) if batch.depth > DEEP and depth else level
    return below.select("qid", "rec_id", "pre")


def _level(batch: QueryBatch, covers: DataFrame, depth: int) -> DataFrame:
    q = batch.nodes.filter(F.col("depth") == depth).select("qid", "qn", "parent_qn", "child_no", "q_children")
    return covers.join(batch.hint(q), ["qid", "qn"])


def _images(below: DataFrame, embedding: str, structural: str, up: DataFrame) -> DataFrame:
    """(qid, qn, rec_id, pre, child_no, image): places where a parent set would have the image as a child."""
    if embedding != "homeo":
        return below.select("qid", F.col("parent_qn").alias("qn"), "rec_id", F.col("parent_pre").alias("pre"), "child_no", F.col("pre").alias("image"))
    if structural == "path":
        return below.select("qid", F.col("parent_qn").alias("qn"), "rec_id", F.explode("path").alias("pre"), "child_no", F.col("pre").alias("image"))
    d, a = below.alias("d"), up.select("qid", "qn", "rec_id", "pre", "last").alias("a")
    on = (F.col("d.qid") == F.col("a.qid")) & (F.col("d.parent_qn") == F.col("a.qn")) & (F.col("d.rec_id") == F.col("a.rec_id"))
    on = on & (F.col("d.pre") > F.col("a.pre")) & (F.col("d.pre") <= F.col("a.last"))
    return d.join(a, on).select(F.col("a.qid"), F.col("a.qn"), F.col("a.rec_id"), F.col("a.pre"), F.col("d.child_no"), F.col("d.pre").alias("image"))


def _up_step(level: DataFrame, below: DataFrame | None, embedding: str, structural: str, matcher: str, most_children: int) -> DataFrame:
    """Sets of a level all of whose query children have an image below them (different ones under iso)."""
    done = level.filter("q_children = 0")
    if below is None:
        return done
    images = _images(below, embedding, structural, level)
    if embedding == "iso":
        ok = matching.injective(images, matcher, most_children)
        return done.unionAll(level.filter("q_children > 0").join(ok, NODE).filter("matched = q_children").select(level.columns))
    if most_children > 62:
        found = images.groupBy(*NODE).agg(F.countDistinct("child_no").alias("have"))
        full = F.col("have") == F.col("q_children")
    else:
        found = images.groupBy(*NODE).agg(F.bit_or(F.expr("shiftleft(1L, child_no)")).alias("have"))
        full = F.bit_count("have") == F.col("q_children")
    return done.unionAll(level.filter("q_children > 0").join(found, NODE).filter(full).select(level.columns))


def _collect(batch: QueryBatch, levels: list[DataFrame], embedding: str, structural: str, matcher: str) -> DataFrame:
    below = None
    for d in range(batch.depth, -1, -1):
        below = _up_step(levels[d], below, embedding, structural, matcher, batch.most_children)
        below = cut(below) if batch.depth > DEEP and d else below
    return below


def _reduce(batch: QueryBatch, levels: list[DataFrame], embedding: str, look: bool = False) -> list[DataFrame] | None:
    """Downwards: each level keeps only sets below a kept image of the parent. With ``look``, None if a level is empty."""
    kept = [cut(levels[0]) if look else levels[0]]
    if look and kept[0].isEmpty():
        return None
    for d in range(1, batch.depth + 1):
        up = kept[-1].select("qid", F.col("qn").alias("parent_qn"), "rec_id", F.col("pre").alias("above")).distinct()
        own = levels[d]
        if embedding == "homeo":
            below = own.select("qid", "parent_qn", "rec_id", "qn", "pre", F.explode("path").alias("above"))
            fit = below.join(up, ["qid", "parent_qn", "rec_id", "above"], "left_semi").select("qid", "qn", "rec_id", "pre").distinct()
            below = own.join(fit, NODE, "left_semi")
        else:
            below = own.join(up.withColumnRenamed("above", "parent_pre"), ["qid", "parent_qn", "rec_id", "parent_pre"], "left_semi")
        kept.append(cut(below) if look or batch.depth > DEEP else below)
        if look and kept[-1].isEmpty():
            return None
    return kept


def _heads(batch: QueryBatch, levels: list[DataFrame], embedding: str) -> DataFrame:
    """Only the head of each path is remembered, so images of siblings may hang on different sets: a superset of the truth."""
    frame = levels[0].select("qid", "qn", "rec_id", "pre", F.col("pre").alias("head"))
    seen = frame.select("qid", "qn", "rec_id", "head")
    for d in range(1, batch.depth + 1):
        above = frame.select("qid", F.col("qn").alias("parent_qn"), "rec_id", F.col("pre").alias("parent_pre"), "head")
        own = levels[d]
        if embedding == "homeo":
            own = own.select("qid", "qn", "parent_qn", "rec_id", "pre", F.explode("path").alias("parent_pre"))
        frame = own.join(above, ["qid", "parent_qn", "rec_id", "parent_pre"]).select("qid", "qn", "rec_id", "pre", "head").distinct()
        seen = seen.unionAll(frame.select("qid", "qn", "rec_id", "head"))
    total = batch.nodes.groupBy("qid").agg(F.count(F.lit(1)).alias("sets"))
    hit = seen.groupBy("qid", "rec_id", "head").agg(F.countDistinct("qn").alias("n"))
    return hit.join(batch.hint(total), "qid").filter("n = sets").select("qid", "rec_id", F.col("head").alias("pre"))


def _record(batch: QueryBatch, covers: DataFrame) -> DataFrame:
    """A record's candidates in one array, each query one predicate over it. For batches of values, hom only.

    One exchange: division and regrouping share the record's partitioning. Queries of one shape
    share a predicate.
    """
    by_shape: dict[str, list[int]] = {}
    for qid, v in batch.values.items():
        by_shape.setdefault(_shape(v), []).append(qid)
    entry = F.struct("qn", "pre", "parent_pre", "depth_s")
    arrays = covers.groupBy("qid", "rec_id").agg(F.collect_list(entry).alias("c"))
    out = None
    for qids in by_shape.values():
        rows = arrays.filter(F.col("qid").isin(qids))
        order = _numbers(batch.values[qids[0]])
        for qn, kids in sorted(order.items(), reverse=True):
            fit = F.filter("c", _is(qn))
            for k in kids:
                fit = F.filter(fit, _above(k))
            rows = rows.withColumn(f"m{qn}", fit).withColumn(f"up{qn}", F.transform(f"m{qn}", lambda c: c["parent_pre"]))
        rows = rows.select("qid", "rec_id", F.explode("m0").alias("m")).select("qid", "rec_id", "m.pre", "m.depth_s")
        out = rows if out is None else out.unionAll(rows)
    return out


def _is(qn: int):
    return lambda c: c["qn"] == qn


def _above(k: int):
    return lambda c: F.array_contains(F.col(f"up{k}"), c["pre"])


def _numbers(v) -> dict[int, list[int]]:
    """Children's numbers of each set, numbered as ``tree_rows`` does."""
    from nestspark.sources.shred import tree_rows

    kids: dict[int, list[int]] = {}
    for row in tree_rows(0, v):
        kids[row[1]] = []
        if row[3] >= 0:
            kids[row[3]].append(row[1])
    return kids


def _shape(v) -> str:
    return repr(sorted(_numbers(v).items()))


def choose(batch: QueryBatch, index: SetIndex) -> str:
    """Top-down if the root's lists are shorter than all others together, else bottom-up."""
    counts = index.postings.join(batch.hint(batch.atoms), "atom").join(batch.hint(batch.nodes.select("qid", "qn", "depth").withColumnRenamed("depth", "d")), ["qid", "qn"])
    n = counts.agg(F.sum((F.col("d") == 0).cast("int")).alias("root"), F.sum((F.col("d") > 0).cast("int")).alias("rest")).first()
    return "top_down" if (n["root"] or 0) < (n["rest"] or 0) else "bottom_up"


def contain(batch: QueryBatch, index: SetIndex, join_type: str = "subset", embedding: str = "hom", algorithm: str = "bottom_up", branching: str = "frames", executor: str = "levels", anchor: str = "root", eps: int = 1, min_fraction: float | None = None, equality: str = "definition", superset: str = "definition", leaf_axis: str = "child", structural: str = "path", matcher: str = "hall", survivors: DataFrame | None = None, cache=None, strategy: str = "all", early_stop: str = "aqe") -> DataFrame:
    """(qid, key) of all answers, or (qid, key, pre) with ``anchor="any"``.

    Where a level of a top-down run is empty nothing is left to do: with ``early_stop="aqe"`` the engine finds that while it runs
    and drops what follows; with ``"driver"`` each level is written and looked at before the next one is planned.
    """
    if early_stop not in ("aqe", "driver") or early_stop == "driver" and algorithm != "top_down":
        raise ValueError("stopping between levels is a way of the top-down algorithm")
    checked(join_type=join_type, embedding=embedding, branching=branching, algorithm=algorithm, leaf_axis=leaf_axis, eps=eps)
    if join_type == "equality" and equality == "definition":
        at = index.nodes if anchor == "any" else index.nodes.filter("depth = 0")
        hit = at.join(batch.hint(batch.canons), "canon").select("qid", "rec_id", "pre")
        return _answers(hit, anchor)
    if join_type == "superset" and superset == "definition":
        return _answers(_held(batch, candidates(batch, index, "superset", survivors=survivors, with_path=False), index, embedding, matcher, anchor), anchor)
    if algorithm == "auto":
        algorithm = choose(batch, index)
    if strategy == "leaf_sets" and not batch.small and (join_type, embedding, anchor, branching) == ("subset", "hom", "root", "frames") and min_fraction is None and survivors is None:
        return _answers(_by_chains(batch, index.nodes), anchor)
    postings = cache.lists(batch) if cache is not None else None
    covers = candidates(batch, index, join_type, eps, min_fraction, leaf_axis, postings, survivors, strategy, with_path=embedding == "homeo", at=None if anchor == "any" else "below" if embedding == "homeo" else "same")
    if batch.depth > DEEP:
        covers = cut(covers)
    if executor == "record" and embedding == "hom" and batch.values is not None and algorithm == "bottom_up":
        return _answers(_record(batch, covers), anchor)
    levels = [_level(batch, covers, d) for d in range(batch.depth + 1)]
    if algorithm == "top_down" and branching == "heads":
        return _answers(_heads(batch, levels, embedding), anchor)
    if algorithm == "top_down":
        levels = _reduce(batch, levels, embedding, early_stop == "driver")
        if levels is None:
            return _answers(covers.limit(0), anchor)
    return _answers(_collect(batch, levels, embedding, structural, matcher), anchor)


def _answers(rows: DataFrame, anchor: str) -> DataFrame:
    own = ["qid", F.col("rec_id").alias("key")]
    return rows.select(*own, "pre").distinct() if anchor == "any" else rows.select(*own).distinct()


def _held(batch: QueryBatch, covers: DataFrame, index: SetIndex, embedding: str, matcher: str, anchor: str) -> DataFrame:
    """Superset by definition: the data's sets are mapped into the query's, so every data child needs a query child."""
    if anchor == "root":
        covers = covers.filter("depth_s > 0 or qn = 0")
    done = None
    for d in range(batch.depth, -1, -1):
        level = _level(batch, covers, d).withColumn("q_path", F.lit(None))
        level = level.drop("q_path").join(batch.hint(batch.nodes.select("qid", "qn", "q_path")), ["qid", "qn"])
        own = level.filter("s_children = 0")
        if done is not None:
            if embedding == "homeo":
                images = done.select("qid", F.explode("q_path").alias("qn"), "rec_id", F.col("parent_pre").alias("pre"), F.col("pre").alias("image"), F.col("qn").alias("of"))
            else:
                images = done.select("qid", F.col("parent_qn").alias("qn"), "rec_id", F.col("parent_pre").alias("pre"), F.col("pre").alias("image"), F.col("qn").alias("of"))
            if embedding == "iso":
                swapped = images.select("qid", "qn", "rec_id", "pre", F.dense_rank().over(_images_of()).alias("nth"), F.col("of").alias("image"))
                ok = matching.injective(swapped.withColumn("child_no", (F.col("nth") - 1).cast("int")).drop("nth"), "kuhn" if matcher == "hall" else matcher, 63)
                hit = level.filter("s_children > 0").join(ok, NODE).filter("matched = s_children")
            else:
                found = images.groupBy(*NODE).agg(F.countDistinct("image").alias("have"))
                hit = level.filter("s_children > 0").join(found, NODE).filter("have = s_children")
            own = own.unionAll(hit.select(level.columns))
        # Under homeo a match serves all query sets above it, so matches of all levels are kept.
        done = own if done is None or embedding != "homeo" else done.unionAll(own)
    return done.filter("qn = 0" if anchor == "any" else "qn = 0 and depth_s = 0")


def _images_of():
    from pyspark.sql import Window

    return Window.partitionBy("qid", "qn", "rec_id", "pre").orderBy("image")


def containment_join(queries: QueryBatch, index: SetIndex, **options) -> DataFrame:
    """All pairs of a query table and a collection, in one job."""
    return contain(queries, index, **options)


def explain_containment(batch: QueryBatch, index: SetIndex, **options) -> DataFrame:
    """(qid, qn, depth, atoms, postings): what each query set asks of the index."""
    hits = batch.atoms.join(index.postings.groupBy("atom").agg(F.count(F.lit(1)).alias("n")), "atom", "left")
    per = hits.groupBy("qid", "qn").agg(F.count(F.lit(1)).alias("atoms"), F.coalesce(F.sum("n"), F.lit(0)).alias("postings"))
    return batch.nodes.select("qid", "qn", "depth").join(per, ["qid", "qn"], "left").fillna(0, ["atoms", "postings"])
