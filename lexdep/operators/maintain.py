"""Incremental maintenance: what a batch of inserts does to the valid and minimal dependencies of a table.

Known dependencies are judged on the data near the inserts; the broken ones enrich all lists that they made redundant;
enriched candidates are judged alike; what broke is repaired by expansion; the survivors are pruned to the minimal ones.
Where enrichment makes more candidates than the limit, discovery on base and inserts gives the change instead: no
candidate is left out. Dependencies that broke without a split pass their verdicts on to the candidates that they made (sharing).

Local data are fetched once for each index and read by everything that follows: gathered as ranks and broadcast where they
are within the bounds of `gather` (dependencies are dealt to the tasks), else as DataFrames (rows are dealt).
"""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field
from threading import Lock

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexdep.functions.durable import cut, ensure_checkpoint_dir
from lexdep.functions.metrics import Metrics
from lexdep.functions.ordering import check_orderable, normalised
from lexdep.model import Attrs, OrderDep, Verdict, by_lhs
from lexdep.operators import index as ix
from lexdep.operators.batch import SAMPLE_ROWS, discover_batch, even_sample
from lexdep.operators.enrich import MAX_CANDIDATES, Candidate, broken_prefixes, closed_list, enrich_od
from lexdep.operators.expand import ExpandOptions, repair_by_expansion
from lexdep.operators.prune import Known, dominated_strictly, keep_minimal
from lexdep.operators.small import CodedTable, SmallTable, dealt, gather, judge_coded
from lexdep.operators.verdicts import PARALLEL_JOBS, bounds_sample, judge, judge_side


@dataclass
class Session:
    """A base table, its dependencies and its indexes, which hold all attributes under the same rule for nulls."""

    base: DataFrame
    attrs: tuple[str, ...]
    sigma: set[OrderDep]
    indexes: list[ix.ListIndex] = field(default_factory=list)
    nulls: str = "drop"
    version: int = 0
    seen_batches: dict[int, int] = field(default_factory=dict)
    metrics: Metrics = field(default_factory=Metrics)

    def __post_init__(self):
        for index in self.indexes:
            if index.nulls != self.nulls or not set(self.attrs) <= set(index.columns):
                raise ValueError(f"the index on {','.join(index.attrs)} lacks an attribute or has another rule for nulls")

    def rows(self) -> DataFrame:
        return normalised(self.base, self.attrs, self.nulls)


@dataclass(frozen=True)
class Change:
    """A row of the change: sign + or -, why and from what."""

    sign: str
    od: OrderDep
    reason: str
    rule: str = ""
    parent: str = ""


DELTA_SCHEMA = "version long, sign string, od_id string, lhs array<string>, rhs array<string>, reason string, rule string, parent_od string"
SIGMA_SCHEMA = "version long, od_id string, lhs array<string>, rhs array<string>"


def check_delta(base: DataFrame, delta: DataFrame, attrs: Sequence[str]) -> None:
    """Raises before any work if the inserts lack an attribute or type it differently."""
    check_orderable(base, attrs)
    check_orderable(delta, attrs)
    for a in attrs:
        if base.schema[a].dataType != delta.schema[a].dataType:
            raise TypeError(f"{a}: {base.schema[a].dataType.simpleString()} in the base, {delta.schema[a].dataType.simpleString()} in the inserts")


class LocalData:
    """What a batch of inserts needs of the base, for every left side; each index is looked up and read once."""

    def __init__(self, sess: Session, delta: DataFrame, gathered: bool = True):
        self.sess, self.delta, self.gathered = sess, delta, gathered
        self._tables: dict[tuple, CodedTable | None] = {}
        self._bounds: list | None = None
        self._count: int | None = None
        self._lock = Lock()
        self._whole: tuple | None = None

    def locate(self) -> None:
        """Looks the inserts up in all indexes at once; later fetches reuse the answers. Where the first index would give
        all of its buckets anyway, and these can be gathered, that table serves every left side and no other is looked up."""
        indexes = self.sess.indexes
        with self.sess.metrics.phase("local_fetch"):
            if indexes and self.gathered and len(ix.touched_buckets(indexes[0], self.delta)) == len(indexes[0].buckets):
                whole = (0, len(indexes[0].attrs))
                self._whole = whole if self.table(whole) is not None else None
            if self._whole is None:
                with ThreadPoolExecutor(PARALLEL_JOBS) as pool:
                    list(pool.map(lambda index: ix.touched_buckets(index, self.delta), indexes))

    def source(self, lhs: Attrs) -> tuple:
        """Which rows serve a left side: (index, length of its list that is looked up, buckets), or () for all of the base.
        All left sides to which an index gives all of its buckets share one source."""
        if self._whole is not None:
            return self._whole
        chosen = ix.pick(self.sess.indexes, lhs)
        if chosen is None:
            return ()
        length = min(len(lhs), len(chosen.attrs))
        touched = ix.touched_buckets(chosen, self.delta, length)
        if len(touched) == len(chosen.buckets):
            whole = next((i for i, other in enumerate(self.sess.indexes) if (id(self.delta), len(other.attrs)) in other.read_cache and len(ix.touched_buckets(other, self.delta)) == len(other.buckets)), None)
            if whole is not None:
                return (whole, len(self.sess.indexes[whole].attrs))
        return (self.sess.indexes.index(chosen), length)

    def rows(self, lhs: Attrs, columns: Sequence[str]) -> DataFrame:
        """Local data of the inserts for one left side, with the inserts; _new marks these."""
        return self._read(self.source(lhs), columns)

    def _read(self, source: tuple, columns: Sequence[str]) -> DataFrame:
        sess = self.sess
        base = ix.fetch_local(sess.base.sparkSession, sess.indexes[source[0]], self.delta, columns, source[1]) if source else sess.rows().select(*columns)
        sess.metrics.add("indexed_fetches" if source else "base_scans")
        return base.withColumn("_new", F.lit(False)).unionByName(self.delta.select(*columns).withColumn("_new", F.lit(True)))

    def table(self, source: tuple) -> CodedTable | None:
        """The gathered rows of a source; None if they are beyond the bounds."""
        with self._lock:
            if source not in self._tables:
                if self._count is None:
                    self._count = self.delta.count()
                index = self.sess.indexes[source[0]] if source else None
                near = ix.touched_rows(index, ix.touched_buckets(index, self.delta, source[1])) if index else self.sess.rows().count()
                self._tables[source] = gather(self._read(source, self.sess.attrs), self.sess.attrs, "_new", near + self._count) if self.gathered else None
            return self._tables[source]

    def base_table(self) -> CodedTable | None:
        """The gathered base, if a source that holds all of it has been gathered."""
        for source, table in self._tables.items():
            index = self.sess.indexes[source[0]] if source else None
            if table is not None and (index is None or len(ix.touched_buckets(index, self.delta, source[1])) == len(index.buckets)):
                return table.unmarked()
        return None

    def bounds(self) -> list:
        """Rows by which ranges of keys are cut."""
        with self._lock:
            if self._bounds is None:
                self._bounds = bounds_sample(self.delta)
            return self._bounds

    def judge(self, ods: Iterable[OrderDep]) -> dict[OrderDep, Verdict]:
        by_source: dict[tuple, list[OrderDep]] = {}
        for lhs, own in by_lhs(ods).items():
            by_source.setdefault(self.source(lhs), []).extend(own)
        found: dict[OrderDep, Verdict] = {}
        spread: list[tuple[Attrs, list[OrderDep]]] = []
        with self.sess.metrics.phase("local_fetch"):
            tables = {source: self.table(source) for source in by_source}
        for source, own in by_source.items():
            table = tables[source]
            if table is None:
                spread.extend(by_lhs(own).items())
            else:
                found |= judge_coded(self.sess.base.sparkSession, table, own)

        def one(item: tuple[Attrs, list[OrderDep]]) -> list[Verdict]:
            columns = sorted({a for od in item[1] for a in (*od.lhs, *od.rhs)})
            return judge_side(self.rows(item[0], columns), *item, "_new", self.bounds())

        with ThreadPoolExecutor(PARALLEL_JOBS) as pool:
            return found | {v.od: v for verdicts in pool.map(one, spread) for v in verdicts}

    def expand(self, verdicts: Sequence[Verdict], options: ExpandOptions) -> dict[OrderDep, set[OrderDep]]:
        """Expansions of each broken dependency; those of one left side share one fetch."""
        by_source: dict[tuple, list[Verdict]] = {}
        for v in verdicts:
            by_source.setdefault(self.source(v.od.lhs), []).append(v)
        found: dict[OrderDep, set[OrderDep]] = {}
        attrs = self.sess.attrs
        for source, own in by_source.items():
            table = self.table(source)
            if table is not None:
                sides = [[v for v in own if v.od in held] for held in map(set, by_lhs(v.od for v in own).values())]
                grown = dealt(self.sess.base.sparkSession, table, sides, lambda t, side: [(v.od, repair_by_expansion(t, v, attrs, options)) for v in side], table.n * 10 * len(own))
                found |= {od: results for side in grown for od, results in side}
                continue
            for lhs, ods in by_lhs(v.od for v in own).items():
                rows, wanted = cut(self.rows(lhs, attrs).drop("_new")), set(ods)
                with ThreadPoolExecutor(PARALLEL_JOBS) as pool:
                    todo = [v for v in own if v.od in wanted]
                    found |= zip((v.od for v in todo), pool.map(lambda v: repair_by_expansion(rows, v, attrs, options), todo), strict=True)
        return found


def delta_validate(sess: Session, delta: DataFrame, ods: Iterable[OrderDep], local: LocalData | None = None, assume_valid_on_base: bool = True) -> dict[OrderDep, Verdict]:
    """Verdicts on base and inserts of dependencies that hold on the base, from local data alone.

    A pair of neighbouring groups counts only if one of them has an insert: all other pairs were neighbours in the base.
    That needs dependencies that hold on the base: with assume_valid_on_base false, one that does not raises.
    """
    ods = list(ods)
    if not assume_valid_on_base:
        wrong = [v.od.od_id for v in judge(sess.rows(), ods).values() if not v.is_valid]
        if wrong:
            raise ValueError(f"not valid on the base: {', '.join(sorted(wrong))}")
    local = local or LocalData(sess, delta)
    fetched = sess.metrics.seconds["local_fetch"]
    with sess.metrics.phase("validate"):
        found = local.judge(ods)
    sess.metrics.seconds["validate"] -= sess.metrics.seconds["local_fetch"] - fetched  # gathering counts there
    sess.metrics.add("validated", len(found))
    return found


def share_by_tie_safety(broken: Iterable[Verdict], candidates: Iterable[Candidate], limit: int = MAX_CANDIDATES, rhs: bool = False) -> dict[OrderDep, OrderDep]:
    """candidate -> origin whose verdict it inherits.

    A dependency w -> v that broke by swaps only still ties v to w; putting v after w in a left side then changes no
    comparison. The origin's verdict and expansions hold for such candidates. rhs: the same for right sides; there it holds
    for whether the candidate is valid, not for its expansions, whose right sides are cut.
    """
    safe = broken_prefixes(v for v in broken if v.split_free >= len(v.od.rhs))
    if not safe:
        return {}
    inherited, closed = {}, {}
    side = (lambda od: od.rhs) if rhs else (lambda od: od.lhs)
    other = (lambda od: od.lhs) if rhs else (lambda od: od.rhs)
    for c in candidates:
        if c.od != c.origin and other(c.od) == other(c.origin) and not c.needs_base:
            if side(c.origin) not in closed:
                closed[side(c.origin)] = closed_list(side(c.origin), safe, limit)
            if side(c.od) in closed[side(c.origin)]:
                inherited[c.od] = c.origin
    return inherited


def maintain_ods(sess: Session, delta: DataFrame, closure: str = "closed", minimality: str = "list_minimal", share: bool = True, prefix_closed: bool = True, options: ExpandOptions | None = None, max_candidates: int = MAX_CANDIDATES, gathered: bool = True) -> list[Change]:
    """The change of the dependencies by the inserts. closure: 'paper' or 'closed' enrichment; gathered: whether local data
    within the bounds are gathered and the dependencies dealt to the tasks, else rows are dealt."""
    check_delta(sess.base, delta, sess.attrs)
    m, options = sess.metrics, options or ExpandOptions()
    if not sess.sigma and sess.base.isEmpty():
        found = discover_batch(delta, sess.attrs, minimality=minimality, nulls=sess.nulls).minimal
        return [Change("+", od, "new", "batch") for od in sorted(found)]
    delta = normalised(delta, sess.attrs, sess.nulls).persist()
    try:
        return _maintain(sess, delta, closure, minimality, share, prefix_closed, options, max_candidates, m, gathered)
    finally:
        delta.unpersist()


def valid_on_base(sess: Session, ods: Iterable[OrderDep], local: LocalData) -> set[OrderDep]:
    """Those that hold on the base. A sample refutes what it can; the rest is judged on all rows, which metrics tell."""
    ods = set(ods)
    if not ods:
        return set()
    if (held := local.base_table()) is not None:
        return {od for od, v in judge_coded(sess.base.sparkSession, held, ods).items() if v.is_valid}
    rows = sess.rows()
    sample = SmallTable(even_sample(rows, SAMPLE_ROWS), sess.attrs)
    ods = {v.od for v in sample.judge(ods).values() if v.is_valid}
    if not ods:
        return set()
    sess.metrics.add("base_scans")
    whole = gather(rows, sess.attrs)
    found = judge(rows, ods) if whole is None else judge_coded(sess.base.sparkSession, whole, ods)
    return {od for od, v in found.items() if v.is_valid}


def _maintain(sess, delta, closure, minimality, share, prefix_closed, options, max_candidates, m, gathered) -> list[Change]:
    local = LocalData(sess, delta, gathered)
    local.locate()
    verdicts = delta_validate(sess, delta, sess.sigma, local)
    broken = {od: v for od, v in verdicts.items() if not v.is_valid}
    kept = set(sess.sigma) - set(broken)
    m.add("broken", len(broken))
    if not broken:
        return []
    with m.phase("enrich"):
        steps = list(broken) if closure == "paper" else broken_prefixes(broken.values())
        candidates: dict[OrderDep, Candidate] = {}
        held: dict = {}
        for od in sorted(sess.sigma):
            made, cut_short = enrich_od(od, steps, closure, max_candidates, held)
            if cut_short:
                m.add("rediscovered")
                return _rediscovered(sess, delta, broken, minimality)
            for c in made:
                if c.od not in sess.sigma and (c.od not in candidates or (candidates[c.od].needs_base and not c.needs_base)):
                    candidates[c.od] = c
        inherited = share_by_tie_safety(broken.values(), candidates.values(), max_candidates) if share else {}
    m.add("candidates", len(candidates))
    m.add("inherited", len(inherited))
    with m.phase("validate"):
        unsure = valid_on_base(sess, (c.od for c in candidates.values() if c.needs_base and c.od not in inherited), local)
    asked = [od for od, c in candidates.items() if od not in inherited and (not c.needs_base or od in unsure)]
    verdicts |= delta_validate(sess, delta, asked, local)

    rule = {od: (c.rule, c.origin.od_id) for od, c in candidates.items()}
    valid = {od for od in asked if verdicts[od].is_valid} | {od for od, origin in inherited.items() if origin in kept}
    to_expand = [verdicts[od] for od in [*broken, *asked] if not verdicts[od].is_valid]
    m.add("expansions", len(to_expand))
    with m.phase("expand"):
        expansions = local.expand(to_expand, options)
        for od, origin in inherited.items():
            if origin in broken:  # the origin's expansions, with what enrichment put in
                for e in expansions[origin]:
                    tail = tuple(a for a in e.lhs[len(origin.lhs) :] if a not in od.lhs)
                    expansions.setdefault(od, set()).add(OrderDep((*od.lhs, *tail), e.rhs))
    for origin, results in expansions.items():
        for od in results:
            rule.setdefault(od, ("expand", origin.od_id))
            valid.add(od)
    m.add("expanded", sum(map(len, expansions.values())))
    with m.phase("prune"):
        minimal = keep_minimal(valid | kept, prefix_closed)
        if minimality == "strict":
            known = Known(valid | kept, prefix_closed)
            minimal = {od for od in minimal if not dominated_strictly(od, sess.attrs, known)}
    out = [Change("-", od, v.reason) for od, v in broken.items()]
    if closure == "closed":
        out += [Change("-", od, "dominated") for od in kept - minimal]
    out += [Change("+", od, "new", *rule[od]) for od in minimal - set(sess.sigma)]
    return sorted(out, key=lambda c: (c.sign, c.od))


def _rediscovered(sess, delta, broken, minimality) -> list[Change]:
    """The change by discovery from scratch on base and inserts."""
    rows = sess.rows().select(*sess.attrs).unionByName(delta.select(*sess.attrs))
    minimal = set(discover_batch(rows, sess.attrs, minimality=minimality, nulls=sess.nulls).minimal)
    out = [Change("-", od, broken[od].reason if od in broken else "dominated") for od in set(sess.sigma) - minimal]
    out += [Change("+", od, "new", "batch") for od in minimal - set(sess.sigma)]
    return sorted(out, key=lambda c: (c.sign, c.od))


def delta_sigma(sess: Session, changes: Iterable[Change]) -> DataFrame:
    rows = [(sess.version + 1, c.sign, c.od.od_id, list(c.od.lhs), list(c.od.rhs), c.reason, c.rule, c.parent) for c in changes]
    return sess.base.sparkSession.createDataFrame(rows, DELTA_SCHEMA)


def sigma_frame(sess: Session) -> DataFrame:
    return sess.base.sparkSession.createDataFrame([(sess.version, od.od_id, list(od.lhs), list(od.rhs)) for od in sorted(sess.sigma)], SIGMA_SCHEMA)


def applied(sigma: set[OrderDep], changes: Iterable[Change]) -> set[OrderDep]:
    changes = list(changes)
    return (sigma - {c.od for c in changes if c.sign == "-"}) | {c.od for c in changes if c.sign == "+"}


def appended(sess: Session, delta: DataFrame) -> list[ix.ListIndex]:
    """The session's indexes with the inserts; the session is left as it was."""
    folder = ensure_checkpoint_dir(sess.base.sparkSession)
    with sess.metrics.phase("index_update"):
        rows = normalised(delta, sess.attrs, sess.nulls)
        with ThreadPoolExecutor(PARALLEL_JOBS) as pool:
            return list(pool.map(lambda index: ix.append(index, rows, folder), sess.indexes))


def apply_delta(sess: Session, changes: Iterable[Change], delta: DataFrame, batch_id: int | None = None) -> Session:
    """The session after the inserts: dependencies, base and indexes. A batch id that was applied before changes nothing.

    Indexes are written first, so a failure leaves the session as it was, and the same batch may be applied again.
    """
    if batch_id is not None and batch_id in sess.seen_batches:
        return sess
    sess.indexes = appended(sess, delta)
    sess.sigma = applied(sess.sigma, changes)
    sess.base = sess.base.select(*sess.attrs).unionByName(delta.select(*sess.attrs))
    sess.version += 1
    if batch_id is not None:
        sess.seen_batches[batch_id] = sess.version
    return sess


def difference(sess: Session, changes: Iterable[Change], delta: DataFrame, **options) -> tuple[set[OrderDep], set[OrderDep]]:
    """Against discovery from scratch: dependencies that the change misses, and that it has beyond."""
    after = applied(sess.sigma, changes)
    truth = discover_batch(sess.base.select(*sess.attrs).unionByName(delta.select(*sess.attrs)), sess.attrs, nulls=sess.nulls, **options).minimal
    return truth - after, after - truth
