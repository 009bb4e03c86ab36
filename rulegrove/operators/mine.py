"""Discovery of diverse top-k rules for a consequent, in a bounded number of rounds.

All rules of a level grow together: their bindings are one DataFrame of arrays, and one grouped
aggregation counts the supports of every extension of every rule.  New nodes are counted by kind
and listed only for accepted extensions that grow further.  The driver sees one row for
each extension, drops the rare ones, merges equal rules by bisimulation signature and exact code,
and sends the accepted extensions back; bindings are checkpointed after each level.  Between
rounds a queue of rule pairs is kept up, and bounds drop rules that can no longer enter it."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import cached_property, reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.patterns import EdgeCond, NodeCond, Pattern, Rule, bisim_signature, canonical_code, distances
from ..sources.graph import PropertyGraph
from .diversify import Bounds, Queue, Scores, best_one, exact, greedy, rule_diff
from .measures import lcwa
from .topology import checkpoint_folder, top_edge_patterns


@dataclass
class Mined:
    """A rule with its figures; level: number of antecedent edges; round: the one that found it.

    usupp and extendable stay unset in the last round, from which nothing grows, unless the result is tallied."""

    rule: Rule
    rid: int
    code: str
    supp_r: int
    supp_qn: int
    conf: float | None
    round: int
    usupp: int = 0
    extendable: bool = False


@dataclass
class MiningResult:
    chosen: list[Mined]
    known: list[Mined]
    logic_rules: list[Mined]
    objective: float
    rounds: int
    counters: dict[str, int]
    scores: Scores | None = None
    #: Counts what the bounds drop in the last round, which changes no rule; None if done or nothing is pruned.
    untold: Callable[[], None] | None = None

    def tallied(self) -> MiningResult:
        """The result with complete counters."""
        if self.untold:
            self.untold()
            self.untold = None
        return self

    def table(self, g: PropertyGraph) -> DataFrame:
        """(rank, rule, supp_r, conf, round, objective): at most k rows."""
        rows = [(i, m.code, m.supp_r, m.conf, m.round, round(self.objective, 6)) for i, m in enumerate(sorted(self.chosen, key=lambda m: (-(m.conf or 0), m.code)), 1)]
        return g.spark.createDataFrame(rows, "rank int, rule string, supp_r bigint, conf double, round int, objective double")


@dataclass(frozen=True)
class Options:
    """Growth and pruning.

    vocabulary: (src_label, elabel, dst_label) that may be added (None: the most frequent
    ``vocabulary_size``); bind_labels: labels of value nodes that are also added with their value;
    max_new_edges: edges added in one round; the flags are the optimisations, off in the baseline."""

    vocabulary: tuple[tuple[str, str, str], ...] | None = None
    vocabulary_size: int = 20
    bind_labels: tuple[str, ...] = ()
    max_new_edges: int = 1
    incremental: bool = True
    reduce: bool = True
    bisim: bool = True
    bound: str = "safe"
    partner: str = "any"


def incident(g: PropertyGraph, vocabulary: list[tuple[str, str, str]], bind_labels: tuple[str, ...]) -> DataFrame:
    """(at, dir, elabel, other, label, value): edges of the vocabulary seen from either end; value only for labels that may be bound."""
    allowed = F.broadcast(g.spark.createDataFrame(vocabulary, "src_label string, elabel string, dst_label string"))  # the vocabulary
    edges = g.edges.join(allowed, ["src_label", "elabel", "dst_label"], "left_semi")
    out = edges.select(F.col("src").alias("at"), F.lit("out").alias("dir"), "elabel", F.col("dst").alias("other"), F.col("dst_label").alias("label"))
    back = edges.select(F.col("dst").alias("at"), F.lit("in").alias("dir"), "elabel", F.col("src").alias("other"), F.col("src_label").alias("label"))
    both = out.unionByName(back)
    if not bind_labels:
        return both.withColumn("value", F.lit(None).cast("string"))
    value = g.nodes.where(F.col("label").isin(*bind_labels)).select(F.col("id").alias("other"), "value")
    return both.join(value, "other", "left")


@dataclass
class _Level:
    """Rules that grow together, with their bindings (rid, vx, side, b): side R from positives, N from negatives."""

    rules: dict[int, Pattern]
    bind: DataFrame


@dataclass
class _Options:
    """Ways to extend bindings: by an edge to a bound node (rid, vx, side, b, KEY, other), one row for each edge, or to a new one (KEY, side, vx), one row for each kind.

    at: the bindings with the nodes that take new ones (rid, vx, side, b, pos, node)."""

    closing: DataFrame
    fresh: DataFrame
    at: DataFrame


#: Nodes with more than this share of all edge ends are hubs, so no more than its inverse; kinds of edges that a hub may have to be broadcast.
HUB_SHARE, HUB_KINDS = 0.001, 50


@dataclass
class Miner:
    g: PropertyGraph
    q: Rule
    sigma: int
    k: int
    d: int
    lam: float
    opts: Options
    counters: dict[str, int] = field(default_factory=lambda: {"generated": 0, "below_sigma": 0, "automorphic": 0, "verified": 0, "pruned_by_bound": 0, "messages": 0})

    def start(self) -> tuple[_Level, int, int]:
        g, p = self.g, self.q.antecedent
        x, y = p.node(p.x), p.node(p.y)
        classes = lcwa(g, self.q).checkpoint()
        pos, neg = classes.where("cls = 'P'").select("id"), classes.where("cls = 'N'").select("id")
        ok = g.candidates(y).select(F.col("id").alias("dst"))
        held = g.relation(self.q.elabel, x.label, y.label).join(ok, "dst", "left_semi").where("src <> dst").join(pos.select(F.col("id").alias("src")), "src", "left_semi")
        r = held.select(F.lit(0).alias("rid"), F.col("src").alias("vx"), F.lit("R").alias("side"), F.array("src", "dst").alias("b"))
        only = g.candidates(y).limit(2).collect() if y.value is not None else []
        known_y = F.lit(only[0]["id"]).cast("long") if len(only) == 1 else F.lit(None).cast("long")
        n = neg.select(F.lit(0).alias("rid"), F.col("id").alias("vx"), F.lit("N").alias("side"), F.array(F.col("id"), known_y).alias("b"))
        bind = r.unionByName(n).checkpoint()
        root = Pattern((x, y), frozenset({EdgeCond(p.x, self.q.elabel, p.y)}), p.x, p.y)
        return _Level({0: root}, bind), pos.count(), neg.count()

    @cached_property
    def vocabulary(self) -> list[tuple[str, str, str]]:
        opts = self.opts
        return list(opts.vocabulary) if opts.vocabulary is not None else [(r["src_label"], r["elabel"], r["dst_label"]) for r in top_edge_patterns(self.g, opts.vocabulary_size).collect()]

    @property
    def pruning(self) -> bool:
        return self.opts.incremental and self.opts.reduce and self.k > 1

    def prepare(self, around: DataFrame) -> None:
        """Keeps the edges, each node's kinds of edges, and the hubs.

        Whether a binding can take a new node of a kind is a matter of how many there are, unless
        they are no more than a pattern has nodes: only then are they listed.  So a hub that every
        binding holds is joined as a few counts, never as its neighbours.  Counts end beyond the
        number of a pattern's nodes, since more tells nothing."""
        self.around, self.listed = around, 2 + self.d * self.opts.max_new_edges
        self.loops = {r["elabel"] for r in around.where("at = other").select("elabel").distinct().collect()}  # relations
        self.kinds = self.kinds_of(around.withColumn("rich", F.lit(None).cast("int"))).checkpoint()
        few = self.kinds.groupBy("at").agg(F.count("*").alias("n")).where(F.col("n") <= HUB_KINDS)
        large = around.groupBy("at").agg(F.count("*").alias("n")).where(F.col("n") > HUB_SHARE * around.count())
        self.hubs = large.join(few, "at", "left_semi").select("at").checkpoint()

    def kinds_of(self, rows: DataFrame) -> DataFrame:
        """(at, dir, elabel, label, value, n, rich, others): kinds of edges at each node, by value too where values may be bound."""
        values = F.when(F.col("value").isNull(), F.array(F.lit(""))).otherwise(F.array(F.lit(""), F.concat(F.lit("="), F.col("value"))))
        out = self.first(rows.withColumn("value", F.explode(values)), ["at", "dir", "elabel", "label", "value"], self.listed + 1)
        return out.withColumn("others", F.when(F.col("n") <= self.listed, F.col("others")))

    @cached_property
    def near(self) -> DataFrame:
        """(at, n, others): each node's neighbours, asked only for what lies beyond a rule."""
        others = self.around.where("at <> other").select("at", "other").distinct()
        return self.first(others.withColumn("rich", F.lit(None).cast("int")), ["at"], self.listed + 2).select("at", "n", F.when(F.col("n") <= self.listed, F.col("others")).alias("others")).checkpoint()

    @cached_property
    def rich_kinds(self) -> DataFrame:
        """The kinds with the number of rich ends: those with more neighbours than a binding can hold."""
        rich = self.near.where(F.col("n") > self.listed + 1).select(F.col("at").alias("other"), F.lit(1).alias("rich"))
        return self.kinds_of(self.around.join(rich, "other", "left")).checkpoint()

    @staticmethod
    def first(rows: DataFrame, key: list[str], most: int) -> DataFrame:
        """(key, n, rich, others) over the first rows of each key, the rich ones before the others: n and rich end at ``most``."""
        ranked = rows.withColumn("rk", F.row_number().over(Window.partitionBy(*key).orderBy(F.col("rich").asc_nulls_last(), "other"))).where(F.col("rk") <= most)
        return ranked.groupBy(*key).agg(F.count("*").alias("n"), F.count("rich").alias("rich"), F.collect_list("other").alias("others"))

    def joined(self, rows: DataFrame, table: DataFrame) -> DataFrame:
        """Rows (node, ...) with the table's rows at their node; those of hubs, which would all meet in one task, by broadcast."""
        hubs = F.broadcast(self.hubs)  # 1 / HUB_SHARE nodes at most, with HUB_KINDS kinds of edges each
        own = F.broadcast(table.join(hubs, "at", "left_semi"))
        rest = rows.join(hubs, F.col("node") == F.col("at"), "left_anti")
        return rows.join(own, F.col("node") == F.col("at")).unionByName(rest.join(table, F.col("node") == F.col("at")))

    def with_kinds(self, at: DataFrame, hop: int, kinds: DataFrame) -> DataFrame:
        """Bindings with the kinds of edges at their node; at the first hop all bindings of an x ask for the same ones, so they are asked once and without b."""
        rows = at.select("rid", "vx", "side", "pos", "node", F.size("b").alias("size"), *(["b"] if hop > 1 else []))
        return rows.distinct().join(kinds, F.col("node") == F.col("at")) if hop == 1 else self.joined(rows, kinds)

    @staticmethod
    def with_bindings(rows: DataFrame, at: DataFrame, hop: int) -> DataFrame:
        """Rows of ``with_kinds`` with b."""
        return rows if hop > 1 else rows.join(at, ["rid", "vx", "side", "pos", "node"])

    def admissible(self, rules: dict[int, Pattern], hop: int) -> list[tuple[int, int, str, int]]:
        """(rid, pos, elabel, close): edges of the vocabulary between two nodes of a pattern that it may still take at this hop."""
        out = []
        for rid, p in rules.items():
            away = distances(p, p.x)
            for i, a in enumerate(p.nodes):
                for j, b in enumerate(p.nodes):
                    if away[a.name] in (hop - 1, hop) and (hop == 1 or max(away[a.name], away[b.name]) == hop):
                        names = {e for s, e, t in self.vocabulary if (s, t) == (a.label, b.label) and (i != j or e in self.loops)}
                        out += [(rid, i, e, j) for e in sorted(names) if EdgeCond(a.name, e, b.name) not in p.edges]
        return out

    def options_of(self, level: _Level, hop: int) -> _Options:
        """Every way to extend every binding by an edge of this hop."""
        spark = self.g.spark
        places = [(rid, i, distances(p, p.x)[n]) for rid, p in level.rules.items() for i, n in enumerate(p.names)]
        places = spark.createDataFrame([(rid, i, h) for rid, i, h in places if h in (hop - 1, hop)], "rid int, pos int, hop int")  # one row for each rule and node
        flat = level.bind.select("rid", "vx", "side", "b", F.posexplode("b").alias("pos", "node")).where(F.col("node").isNotNull())
        flat = flat.join(F.broadcast(places), ["rid", "pos"])
        closing_key = (F.lit("close").alias("kind"), F.lit("").alias("label"), F.lit("").alias("value"))
        pairs = spark.createDataFrame(self.admissible(level.rules, hop), "rid int, pos int, elabel string, close int")  # a few rows for each rule
        pairs = level.bind.join(F.broadcast(pairs), "rid").withColumn("node", F.get("b", "pos")).withColumn("other", F.get("b", "close")).where("node IS NOT NULL AND other IS NOT NULL")
        ends = self.around.where("dir = 'out'").select(F.col("at").alias("node"), "dir", "elabel", "other")
        closing = pairs.join(ends, ["node", "elabel", "other"]).select("rid", "vx", "side", "b", "pos", "dir", "elabel", *closing_key, "close", "other")
        at = flat.where(F.col("hop") == hop - 1).select("rid", "vx", "side", "b", "pos", "node")
        # a kind of more nodes than the pattern has of its label always has a new one, whatever the binding
        held = [(rid, label, sum(n.label == label for n in p.nodes)) for rid, p in level.rules.items() for label in sorted({x for s, _, t in self.vocabulary for x in (s, t)})]
        held = F.broadcast(spark.createDataFrame(held, "rid int, label string, held int"))  # one row for each rule and label
        kinds = self.with_kinds(at, hop, self.kinds).join(held, ["rid", "label"]).withColumn("kind", F.lit("new")).withColumn("close", F.lit(-1))
        sure, new = F.col("n") > F.col("held"), F.size(F.array_except("others", "b")) > 0
        if hop == 1:
            fresh = kinds.where(sure).select(*self.KEY, "side", "vx").unionByName(self.with_bindings(kinds.where(~sure), at, hop).where(new).select(*self.KEY, "side", "vx"))
        else:  # one pass: every row has its binding
            fresh = kinds.where(sure | new).select(*self.KEY, "side", "vx")
        y = self.q.antecedent.node(self.q.antecedent.y)
        if y.value is None:  # negatives bind y with the first edge that touches it; "=" marks the same edge as a closing one
            late = flat.where((F.col("side") == "N") & F.col("b")[1].isNull()).join(self.around, (F.col("node") == F.col("at")) & (F.col("label") == y.label)).where(F.array_position("b", F.col("other")) == 0)
            late = late.join(self.g.candidates(y).withColumnRenamed("id", "other"), "other", "left_semi")
            forward = late.where("dir = 'out'").select("rid", "vx", "side", "b", "pos", "dir", "elabel", *closing_key, F.lit(1).alias("close"), "other")
            # an edge from y towards a bound node is, seen from y, a closing edge out of place 1
            backward = late.where("dir = 'in'").select("rid", "vx", "side", "b", F.lit(1).alias("pos"), F.lit("out").alias("dir"), "elabel", *closing_key, F.col("pos").alias("close"), "other")
            closing = closing.unionByName(forward).unionByName(backward)
        return _Options(closing, fresh, at)

    KEY = ("rid", "pos", "dir", "elabel", "kind", "label", "value", "close")

    def by_entity(self, options: _Options) -> DataFrame:
        """(KEY, side, vx), distinct, written once."""
        rows = options.closing.select(*self.KEY, "side", "vx").unionByName(options.fresh.select(*self.KEY, "side", "vx")).distinct()
        path = f"{self.g.spark.sparkContext.getCheckpointDir()}/entities-{uuid.uuid4().hex}"
        rows.write.parquet(path)
        return self.g.spark.read.schema(rows.schema).parquet(path)

    def count(self, entities: DataFrame) -> tuple[list, int]:
        """(one row for each extension that reaches sigma, number of all that occur): the messages of a level.

        Rare extensions, one for each value of a bound label at worst, stay on the executors."""
        every = entities.groupBy(*self.KEY).agg(F.count_if(F.col("side") == "R").alias("supp_r"), F.count_if(F.col("side") == "N").alias("supp_qn")).where(F.col("supp_r") > 0).checkpoint()
        return every.where(F.col("supp_r") >= self.sigma).collect(), every.count()

    def extended(self, p: Pattern, row, hop: int) -> Pattern | None:
        """The pattern with the row's edge, or None if the edge is there, is the consequent, or leads beyond the hop."""
        names = p.names
        at = names[row["pos"]]
        if row["kind"] == "close":
            other, nodes = names[row["close"]], p.nodes
            away = distances(p, p.x)
            if max(away[at], away[other]) != hop and hop > 1:
                return None
        else:
            other = f"n{len(names)}"
            nodes = (*p.nodes, NodeCond(other, row["label"], row["value"][1:] if row["value"] else None))
        edge = EdgeCond(at, row["elabel"], other) if row["dir"] == "out" else EdgeCond(other, row["elabel"], at)
        if edge in p.edges:
            return None
        return Pattern(nodes, p.edges | {edge}, p.x, p.y)

    def grown(self, closing: DataFrame, fresh: DataFrame) -> DataFrame:
        """(rid, vx, side, b) after accepted extensions (bindings with their KEY and ``next``)."""
        with_y = F.when((F.col("close") == 1) & F.col("b")[1].isNull() | (F.col("pos") == 1) & F.col("b")[1].isNull(), F.array(F.col("b")[0], F.col("other")))
        rest = F.slice("b", 3, F.greatest(F.size("b") - 2, F.lit(0)))
        closed = closing.select(F.col("next").alias("rid"), "vx", "side", F.when(with_y.isNotNull(), F.concat(with_y, rest)).otherwise(F.col("b")).alias("b"))
        ends = self.around.select(F.col("at").alias("node"), "dir", "elabel", "label", "other", F.concat(F.lit("="), F.col("value")).alias("_value"))
        larger = fresh.join(ends, ["node", "dir", "elabel", "label"]).where((F.col("value") == "") | (F.col("value") == F.col("_value"))).where(F.array_position("b", F.col("other")) == 0)
        return closed.unionByName(larger.select(F.col("next").alias("rid"), "vx", "side", F.concat("b", F.array("other")).alias("b"))).distinct()

    def accepted_rows(self, accepted: list[tuple]) -> DataFrame:
        return F.broadcast(self.g.spark.createDataFrame(accepted, "rid int, pos int, dir string, elabel string, kind string, label string, value string, close int, next int"))  # few hundred rows

    def advance(self, options: _Options, accepted: list[tuple]) -> DataFrame:
        """Bindings of the accepted extensions."""
        rows = self.accepted_rows(accepted)
        return self.grown(options.closing.join(rows, list(self.KEY)), options.at.join(rows.where("kind = 'new'"), ["rid", "pos"])).checkpoint()

    def finish(self, entities: DataFrame, accepted: list[tuple]) -> DataFrame:
        """(rid, vx) of the positives of the accepted extensions."""
        return entities.where("side = 'R'").join(self.accepted_rows(accepted), list(self.KEY)).select(F.col("next").alias("rid"), "vx").distinct()

    def finish_beyond(self, options: _Options, accepted: list[tuple], rules: dict[int, Pattern], hop: int) -> DataFrame:
        """(rid, vx) of the positives of the accepted extensions that have an edge beyond; nothing grows from these, so new nodes are listed only where their number doesn't tell."""
        rows, at = self.accepted_rows(accepted), options.at.where("side = 'R'")
        fresh = self.with_kinds(at, hop, self.rich_kinds).withColumn("kind", F.lit("new")).withColumn("close", F.lit(-1)).join(rows, list(self.KEY))
        # more nodes of this kind with more neighbours than the binding can hold: one of them is new and leads on
        sure = F.col("rich") > F.col("size")
        listed = self.grown(options.closing.where("side = 'R'").join(rows, list(self.KEY)), self.with_bindings(fresh.where(~sure), at, hop).drop("at", "others", "n", "rich", "size"))
        return fresh.where(sure).select(F.col("next").alias("rid"), "vx").unionByName(self.beyond(listed, rules, hop)).distinct()

    def run(self) -> MiningResult:
        checkpoint_folder(self.g.spark)
        opts, counters = self.opts, self.counters
        self.prepare(incident(self.g, self.vocabulary, opts.bind_labels).checkpoint())
        level, pos, neg = self.start()
        if pos == 0:  # the consequent occurs nowhere: nothing to learn
            return MiningResult([], [], [], 0.0, 0, counters)
        n = float(pos * max(1, neg))
        known: dict[str, Mined] = {}
        logic: list[Mined] = []
        seen: dict[str, set[str]] = {}
        matches, diffs, by_id = None, {}, {}
        scores = Scores({}, lambda a, b: diffs.get((min(a, b), max(a, b)), 1.0), n, self.k, self.lam)
        queue, alive, next_id, rounds = Queue(scores, opts.partner), set(), 0, 0
        untold = None

        for hop in range(1, self.d + 1):
            rounds = hop
            fresh: dict[str, Mined] = {}
            step, parts, ended, last = level, [level], None, hop == self.d
            for i in range(opts.max_new_edges):
                options = self.options_of(step, hop)
                entities = self.by_entity(options)
                messages, occurring = self.count(entities)
                counters["messages"] += len(messages)
                counters["generated"] += occurring
                counters["below_sigma"] += occurring - len(messages)
                accepted, rules = [], {}
                for row in sorted(messages, key=lambda r: tuple(map(str, (r[c] for c in self.KEY)))):
                    p = self.extended(step.rules[row["rid"]], row, hop)
                    if p is None:
                        continue
                    # the signature is a cheap key; without it every code is compared with every other
                    bucket = seen.setdefault(bisim_signature(p) if opts.bisim else "", set())
                    code = canonical_code(p)
                    if code in bucket:
                        counters["automorphic"] += 1
                        continue
                    bucket.add(code)
                    next_id += 1
                    counters["verified"] += 1
                    antecedent = Pattern(p.nodes, p.edges - {self.q.consequent}, p.x, p.y)
                    qn = row["supp_qn"]
                    conf = row["supp_r"] * neg / (qn * pos) if qn else None
                    m = Mined(Rule(code, antecedent, self.q.elabel), next_id, code, row["supp_r"], qn, conf, hop)
                    accepted.append(tuple(row[c] for c in self.KEY) + (next_id,))
                    rules[next_id] = p
                    if conf is None:
                        logic.append(m)
                        del rules[next_id]  # no extension of it can have a counter-example
                        accepted.pop()
                    else:
                        fresh[code] = m
                if not accepted:
                    break
                if last and i == opts.max_new_edges - 1:
                    ended = (options, accepted, rules)
                    break
                step = _Level(rules, self.advance(options, accepted))
                parts.append(step)
            if not fresh:
                break
            grown = _Level({i: p for part in parts[1:] for i, p in part.rules.items()}, reduce(DataFrame.unionByName, [part.bind for part in parts[1:]] or [level.bind.limit(0)]))
            positives = grown.bind.where("side = 'R'")
            own = positives.select("rid", "vx").distinct()
            own = own.unionByName(self.finish(entities, accepted)) if ended else own
            if not last:  # what grows from here
                self.upper(self.beyond(positives, grown.rules, hop), fresh)
            by_id.update({m.rid: c for c, m in fresh.items()})
            own = own.select(F.col("rid").alias("rule"), F.col("vx").alias("id")).checkpoint()
            matches = own if matches is None else matches.unionByName(own)
            known.update(fresh)
            scores.conf.update({c: m.conf for c, m in fresh.items()})
            alive |= set(fresh)
            if self.k > 1:
                # only pairs with a rule of this round are new
                live = F.broadcast(self.g.spark.createDataFrame([(i, c in fresh) for i, c in by_id.items() if c in alive or c in queue.used()], "rule int, fresh boolean"))
                for r in rule_diff(matches.join(live, "rule")).collect():
                    diffs[tuple(sorted((by_id[r["rule_i"]], by_id[r["rule_j"]])))] = r["diff"]
            grow = {c for c, m in fresh.items() if m.extendable}
            if opts.incremental and self.k > 1:
                queue.update(fresh, alive)
                full = self.pruning and len(queue.pairs) == queue.room

                def bounded(fresh=fresh, alive=alive, grow=grow) -> tuple[set[str], set[str]]:
                    upper = {c: m.usupp * neg / pos for c, m in fresh.items()}
                    kept = Bounds(scores, upper, opts.bound).reduce(queue.weakest()[0], alive, grow, queue.used())
                    counters["pruned_by_bound"] += len(alive) + len(grow) - len(kept[0]) - len(kept[1])
                    return kept

                def last_bounded(fresh=fresh, positives=positives, rules=grown.rules, hop=hop, ended=ended) -> None:
                    further = [self.finish_beyond(*ended, hop)] if ended else []
                    self.upper(reduce(DataFrame.unionByName, [self.beyond(positives, rules, hop), *further]), fresh)
                    bounded(grow={c for c, m in fresh.items() if m.extendable})

                if full and last:
                    untold = last_bounded
                elif full:
                    alive, grow = bounded()
            keep = {fresh[c].rid for c in grow}
            if not keep or hop == self.d:
                break
            ids = F.broadcast(self.g.spark.createDataFrame([(i,) for i in sorted(keep)], "rid int"))
            level = _Level({i: p for i, p in grown.rules.items() if i in keep}, grown.bind.join(ids, "rid", "left_semi").select("rid", "vx", "side", "b"))
        if self.k == 1:
            names = best_one(scores, scores.conf)
        elif opts.incremental:
            names = queue.chosen() if len(known) > self.k else sorted(known)
        else:
            names = greedy(scores, known)
        return MiningResult([known[c] for c in names], list(known.values()), logic, scores.objective(names), rounds, counters, scores, untold)

    def beyond(self, positives: DataFrame, rules: dict[int, Pattern], hop: int) -> DataFrame:
        """(rid, vx) of bindings with an edge that leaves a node at this hop."""
        rim = [(rid, i) for rid, p in rules.items() for i, n in enumerate(p.names) if distances(p, p.x)[n] == hop]
        places = F.broadcast(self.g.spark.createDataFrame(rim, "rid int, pos int"))  # one row for each rule and outermost node
        flat = positives.select("rid", "vx", "b", F.posexplode("b").alias("pos", "at")).join(places, ["rid", "pos"])
        return self.joined(flat.withColumnRenamed("at", "node"), self.near).where(F.col("others").isNull() | (F.size(F.array_except("others", "b")) > 0)).select("rid", "vx").distinct()

    def upper(self, beyond: DataFrame, fresh: dict[str, Mined]) -> None:
        """Sets usupp and extendable: positives with an edge that leaves a node at this hop."""
        got = {r["rid"]: r["n"] for r in beyond.groupBy("rid").agg(F.count("*").alias("n")).collect()}
        for m in fresh.values():
            m.usupp = got.get(m.rid, 0)
            m.extendable = m.usupp >= max(1, self.sigma)


def consequent(x: NodeCond, elabel: str, y: NodeCond) -> Rule:
    """A rule with an empty antecedent: the predicate to learn about."""
    return Rule("q", Pattern((x, y), frozenset(), x.name, y.name), elabel)


def described(rule: Rule) -> str:
    """Edges with their ends as kind, value and distance from x, and the number of nodes: readable, and apart for all patterns of at most two edges."""
    p, away = rule.antecedent, distances(rule.whole, rule.antecedent.x)
    name = {n.name: n.name if n.name in (p.x, p.y) else f"{n.label}{'' if n.value is None else f'={n.value}'}@{away[n.name]}" for n in p.nodes}
    return ", ".join(sorted(f"{name[e.src]}>{e.elabel}>{name[e.dst]}" for e in p.edges)) + f" [{len(p.nodes)}]"


def figures(g: PropertyGraph, out: MiningResult) -> DataFrame:
    """(rule, supp_r, supp_qn, conf) of every rule that a run knows, by readable names."""
    return g.spark.createDataFrame([(described(m.rule), m.supp_r, m.supp_qn, m.conf) for m in out.known], "rule string, supp_r bigint, supp_qn bigint, conf double")


def mine_diverse(g: PropertyGraph, q: Rule, sigma: int, k: int, d: int, lam: float = 0.5, opts: Options = Options()) -> MiningResult:
    """Top-k rules for the consequent with support at least sigma and radius at most d; objective at least half of the best."""
    return Miner(g, q, sigma, k, d, lam, opts).run()


def mine_plain(g: PropertyGraph, q: Rule, sigma: int, k: int, d: int, lam: float = 0.5, opts: Options = Options()) -> MiningResult:
    """Baseline: the same growth without upkeep of the queue, bounds or signatures; selection at the end."""
    from dataclasses import replace

    return Miner(g, q, sigma, k, d, lam, replace(opts, incremental=False, reduce=False, bisim=False)).run()


def discover_then_diversify(g: PropertyGraph, q: Rule, sigma: int, k: int, d: int, lam: float = 0.5, opts: Options = Options(), best: bool = False) -> MiningResult:
    """Baseline: all rules first, then the greedy choice (best: the exact one, for small sets)."""
    out = mine_plain(g, q, sigma, k, d, lam, opts)
    if best and out.scores:
        names = exact(out.scores, out.scores.conf)
        by = {m.code: m for m in out.known}
        return MiningResult([by[c] for c in names], out.known, out.logic_rules, out.scores.objective(names), out.rounds, out.counters, out.scores)
    return out


def mine_topk(g: PropertyGraph, q: Rule, sigma: int, k: int, d: int, metric: str = "bayes_lcwa", opts: Options = Options()) -> list[Mined]:
    """The k rules with the largest confidence alone; pca ranks by supp(R) / supp(Q and not q)."""
    found = mine_plain(g, q, sigma, 2, d, 0.0, opts).known
    value = (lambda m: m.conf) if metric == "bayes_lcwa" else (lambda m: m.supp_r / m.supp_qn)
    return sorted(found, key=lambda m: (-value(m), m.code))[:k]


def mine_diverse_many(g: PropertyGraph, qs: list[Rule], sigma: int, k: int, d: int, lam: float = 0.5, opts: Options = Options()) -> dict[str, MiningResult]:
    """Several consequents over one persisted graph, by y's condition."""
    g = g.persist()
    try:
        return {f"{q.elabel}{q.antecedent.node(q.antecedent.y).condition}": mine_diverse(g, q, sigma, k, d, lam, opts) for q in qs}
    finally:
        g.unpersist()


def frequent_consequents(g: PropertyGraph, m: int, elabel: str | None = None) -> list[Rule]:
    """The m most frequent kinds of edges (of one relation, if given) as consequents; y is bound to the kind's most frequent value where its nodes have values."""
    g = g if elabel is None else PropertyGraph(g.nodes, g.edges.where(F.col("elabel") == elabel))
    out = []
    for r in top_edge_patterns(g, m).collect():
        ends = g.relation(r["elabel"], r["src_label"], r["dst_label"]).groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("n"))
        top = ends.join(g.nodes.where("value IS NOT NULL").select("id", "value"), "id").orderBy(F.col("n").desc(), "value").limit(1).collect()
        out.append(consequent(NodeCond("x", r["src_label"]), r["elabel"], NodeCond("y", r["dst_label"], top[0]["value"] if top else None)))
    return out


def mine_diverse_auto(g: PropertyGraph, m: int, sigma: int, k: int, d: int, lam: float = 0.5, opts: Options = Options(), elabel: str | None = None) -> dict[str, MiningResult]:
    """No consequent given: frequent ones are taken from the graph."""
    return mine_diverse_many(g, frequent_consequents(g, m, elabel), sigma, k, d, lam, opts)


def frequent_patterns(g: PropertyGraph, sigma: int, max_edges: int, vocabulary_size: int = 20) -> list[tuple[Pattern, int]]:
    """Baseline without a consequent: patterns whose nodes all have at least sigma distinct images, grown edge by edge."""
    checkpoint_folder(g.spark)
    kinds = [(r["src_label"], r["elabel"], r["dst_label"]) for r in top_edge_patterns(g, vocabulary_size).collect()]
    around = incident(g, kinds, ()).drop("value").checkpoint()
    level: list[tuple[Pattern, DataFrame]] = []
    found: list[tuple[Pattern, int]] = []
    seen: set[str] = set()

    def mni(rows: DataFrame, n: int) -> int:
        got = rows.agg(*[F.count_distinct(F.col("b")[i]).alias(f"c{i}") for i in range(n)]).first()
        return min(got)

    def code(p: Pattern) -> str:
        """Equality without designated nodes: the least code over all choices of x and y."""
        return min(canonical_code(Pattern(p.nodes, p.edges, a, b)) for a in p.names for b in p.names if a != b)

    for a, e, b in kinds:
        p = Pattern((NodeCond("x", a), NodeCond("y", b)), frozenset({EdgeCond("x", e, "y")}))
        rows = g.relation(e, a, b).where("src <> dst").select(F.array("src", "dst").alias("b")).checkpoint()
        n = mni(rows, 2)
        if n >= sigma:
            seen.add(code(p))
            found.append((p, n))
            level.append((p, rows))
    for _ in range(max_edges - 1):
        grown = []
        for p, rows in level:
            flat = rows.select("b", F.posexplode("b").alias("pos", "node"))
            near = flat.join(around, flat["node"] == around["at"]).withColumn("close", (F.array_position("b", F.col("other")) - 1).cast("int"))
            own = near.where("close < 0 OR dir = 'out'").withColumn("label", F.when(F.col("close") < 0, F.col("label")).otherwise(""))
            own = own.select("b", "pos", "dir", "elabel", "label", F.greatest("close", F.lit(-1)).alias("close"), "other")
            key = ["pos", "dir", "elabel", "label", "close"]
            n_old = len(p.names)
            counts = own.groupBy(*key).agg(F.least(*[F.count_distinct(F.col("b")[i]) for i in range(n_old)]).alias("old"), F.count_distinct("other").alias("end"))
            counts = counts.withColumn("mni", F.when(F.col("close") < 0, F.least("old", "end")).otherwise(F.col("old"))).where(F.col("mni") >= sigma)
            accepted = []
            for r in sorted(counts.collect(), key=lambda r: tuple(map(str, r))):  # the frequent extensions of one pattern
                at = p.names[r["pos"]]
                new = r["close"] < 0
                other = f"n{len(p.names)}" if new else p.names[r["close"]]
                edge = EdgeCond(at, r["elabel"], other) if r["dir"] == "out" else EdgeCond(other, r["elabel"], at)
                if edge in p.edges:
                    continue
                larger = Pattern((*p.nodes, NodeCond(other, r["label"])) if new else p.nodes, p.edges | {edge}, p.x, p.y)
                c = code(larger)
                if c in seen:
                    continue
                seen.add(c)
                found.append((larger, r["mni"]))
                accepted.append((larger, r))
            for larger, r in accepted:
                rows_of = own.where((F.col("pos") == r["pos"]) & (F.col("dir") == r["dir"]) & (F.col("elabel") == r["elabel"]) & (F.col("label") == r["label"]) & (F.col("close") == r["close"]))
                grown.append((larger, rows_of.select((F.concat("b", F.array("other")) if r["close"] < 0 else F.col("b")).alias("b")).distinct().checkpoint()))
        level = grown
    return found
