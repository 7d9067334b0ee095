"""The clustering loops.

Items lie bucketed by item_id with their band keys, and so do the labels of every pass: they meet without a shuffle, and
tokens never move.  Each pass is one plan whose result is written to the shared folder, where it takes the place of the
one before; the driver sees one row of counters a pass.
Labels are bulk by default: a pass reads the labels of the pass before.  ``blocks`` splits the items by hash and
refreshes the labels between blocks, down to the one-by-one rule of the original, which one task follows.
"""

from __future__ import annotations

import json
import time
from dataclasses import asdict, dataclass, field, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from bandwagon.functions.hashing import md5_long
from bandwagon.operators import assign, cells, centroids, index
from bandwagon.plans.problem import Categorical, CentroidProblem
from bandwagon.plans import planner
from bandwagon.sources.tables import co_located, forget, lies_by, observed, written

Modes = DataFrame | assign.HeldModes
TRACE = "run string, iteration int, seconds double, moves long, comparisons long, avg_shortlist double, cost double"
#: The one-by-one rule is refused beyond so many items; None: never.
IMMEDIATE_ITEMS: int | None = None


def _counts() -> dict[str, Column]:
    return {"n": F.count(F.lit(1)), "cost": F.sum("distance")}


def _moves() -> dict[str, Column]:
    return _counts() | {"moves": F.count_if(F.col("cluster_id") != F.col("old"))}


def _touched(labels: DataFrame) -> DataFrame:
    """The clusters that items have left or joined in a pass."""
    return labels.where("cluster_id <> old").select(F.explode(F.array("cluster_id", "old")).alias("cluster_id")).distinct()


def _gone(*frames: Modes | None) -> None:
    for x in frames:
        x.forget() if isinstance(x, assign.HeldModes) else forget(x)


def _swept(spark: SparkSession, moves: int, n: int) -> None:
    """Shuffle files of a pass stay until the driver collects its garbage; after passes that have sent a large share of the items it is asked to."""
    if 32 * moves > n:
        spark._jvm.System.gc()


@dataclass
class ClusterModel:
    labels: DataFrame
    modes: DataFrame
    trace: list[tuple]
    settings: dict
    problem: CentroidProblem
    band_rows: DataFrame | None = None
    files: tuple[DataFrame | None, ...] = ()

    def forget(self) -> None:
        """Deletes the files of the model, for those who are done with it; modes that it was given stay."""
        forget(*self.files)

    def trace_frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.trace, TRACE)

    def seconds(self) -> float:
        """All passes with the one-off hashing and the seed pass."""
        return sum(t[2] for t in self.trace)

    def transform(self, items: DataFrame) -> DataFrame:
        """item_id, cluster_id, distance of new items: shortlists from the index where they have a bucket, else a full search."""
        if self.band_rows is None:
            return self.problem.full_search(items, self.modes, None)
        s = self.settings
        new = index.from_signatures(self.problem.signatures(items, s["bands"] * s["rows"], s["seed"]), s["bands"], s["rows"])
        pairs = written(index.shortlist_pairs(new, index.label_index(self.band_rows, self.labels)), "new-pairs")
        known = items.join(pairs.select("item_id").distinct(), "item_id", "left_semi")
        wide = known.select("item_id", "tokens").join(pairs, "item_id").join(self.modes, "cluster_id")
        near = wide.groupBy("item_id").agg(F.min(F.struct(self.problem.distance(F.col("tokens"), F.col("mode")).alias("distance"), "cluster_id")).alias("x")).select("item_id", "x.cluster_id", "x.distance")
        rest = items.join(pairs.select("item_id").distinct(), "item_id", "left_anti")
        return near.unionByName(self.problem.full_search(rest, self.modes, None))

    def explain_shortlist(self, item_id: int) -> DataFrame:
        if self.band_rows is None:
            raise ValueError("an exhaustive model has no index")
        return index.explain_shortlist(item_id, self.band_rows, self.labels)

    def summary(self) -> DataFrame:
        """cluster_id, size, mean distance."""
        sizes = self.labels.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("size"), F.avg("distance").alias("mean_distance"))
        return self.modes.select("cluster_id").join(sizes, "cluster_id", "left").select("cluster_id", F.coalesce("size", F.lit(0)).alias("size"), "mean_distance")

    def save(self, path: str) -> None:
        spark = self.labels.sparkSession
        self.labels.write.parquet(f"{path}/labels")
        self.modes.write.parquet(f"{path}/modes")
        if self.band_rows is not None:
            self.band_rows.write.parquet(f"{path}/band_rows")
        self.trace_frame(spark).write.parquet(f"{path}/trace")
        spark.createDataFrame([(json.dumps(self.settings),)], "settings string").coalesce(1).write.text(f"{path}/settings")

    @staticmethod
    def load(spark: SparkSession, path: str, problem: CentroidProblem | None = None) -> ClusterModel:
        settings = json.loads(spark.read.text(f"{path}/settings").first()[0])
        rows = spark.read.parquet(f"{path}/band_rows") if settings["indexed"] else None
        trace = [tuple(r) for r in spark.read.parquet(f"{path}/trace").orderBy("iteration").collect()]
        return ClusterModel(spark.read.parquet(f"{path}/labels"), spark.read.parquet(f"{path}/modes"), trace, settings, problem or Categorical(), rows)


@dataclass
class Start:
    """Seed pass and the modes after it, which are the same for all runs with the same seeds; their seconds count in each run."""

    labels: DataFrame
    seconds: float
    modes: Modes
    mode_seconds: float

    def forget(self) -> None:
        _gone(self.labels, self.modes)


@dataclass(frozen=True)
class ExhaustiveClustering:
    """The baseline: every pass compares every item with every centroid."""

    k: int
    seed: int = 1
    max_iter: int = 10
    stop: str = "no_moves"  # or "cost": also stop when the cost no longer falls; or "never": all max_iter passes
    seeds: str = "random"  # or "distinct"
    problem: CentroidProblem = field(default_factory=Categorical)
    modes_0: DataFrame | None = None  # the same seeds for several settings
    start_0: Start | None = None  # what started() has made of the same seeds and items
    name: str = "exhaustive"

    def start(self, items: DataFrame) -> DataFrame:
        if self.modes_0 is not None:
            return self.modes_0
        make = centroids.seed_distinct if self.seeds == "distinct" else centroids.seed_random
        args = (items, self.k) if self.seeds == "distinct" else (items, self.k, self.seed)
        return self.saved(make(*args))

    def _taken(self, items: DataFrame) -> DataFrame:
        """item_id, tokens, by item_id; packed items stay so where all steps have kernels for them."""
        kernels = type(self.problem) is Categorical and self._holds() and self.problem.family == "affine"
        if lies_by(items, "item_id") and (kernels or not cells.is_packed(items)):
            return items.select("item_id", "tokens")
        rows = items.select("item_id", "tokens")
        return co_located(rows if kernels else cells.unpacked(rows), "item_id", "items")

    def saved(self, modes: DataFrame) -> DataFrame:
        kind = modes.schema["mode"].dataType
        observe = assign.mode_size(kind.elementType.typeName() in ("long", "integer")) if isinstance(kind, T.ArrayType) else None
        return written(modes, "modes", observe=observe)

    def started(self, items: DataFrame) -> Start:
        """For several runs on items that lie by item_id."""
        t = time.perf_counter()
        modes = self.start(items)
        labels = co_located(self.problem.full_search(items, modes, None), "item_id", "labels", observe=_counts())
        observed(labels)
        u = time.perf_counter()
        return Start(labels, u - t, self._renewed(items, labels, modes), time.perf_counter() - u)

    def _renewed(self, items: DataFrame, labels: DataFrame, modes: Modes, n: int | None = None) -> Modes:
        """New modes, written or held; by a kernel where clusters are small and the cells few, as their votes would hardly collapse. labels: of the clusters that have changed, at least."""
        n = observed(labels)["n"] if n is None else n
        if type(self.problem) is Categorical and centroids.packs(items, n, self.k):
            held = (modes if isinstance(modes, assign.HeldModes) else assign.HeldModes.of(modes)) if self._holds() else None
            if held and cells.is_packed(items):
                return held.renewed(centroids.packed_modes(items, labels, raw=True))
            new = centroids.packed_modes(items, labels)
            now = held.renewed(new) if held else None
            if now is not None:
                return now
        else:
            new = self.problem.update(items, labels)
        return self.saved(centroids.kept_when_empty(new, modes.frame() if isinstance(modes, assign.HeldModes) else modes))

    def _recounted(self, items: DataFrame, labels: DataFrame, touched: DataFrame | None, modes: Modes) -> Modes:
        """New modes; clusters that have not changed keep theirs."""
        if touched is None:
            return self._renewed(items, labels, modes)
        few = F.broadcast(touched) if 4 * self.k <= assign.BROADCAST_BYTES else touched  # k numbers at most
        return self._renewed(items, labels.join(few, "cluster_id", "left_semi"), modes, observed(labels)["n"])

    def _holds(self) -> bool:
        """Whether a loop's steps take modes that the driver holds."""
        return getattr(self.problem, "form", "") in ("match", "dense")

    def _framed(self, modes: Modes) -> DataFrame:
        if not isinstance(modes, assign.HeldModes):
            return modes
        out = self.saved(modes.frame())
        if not self._lent(modes):
            modes.forget()
        return out

    def _lent(self, frame: Modes | None) -> bool:
        """Whether others may still read it."""
        return frame is self.modes_0 or self.start_0 is not None and any(frame is x for x in (self.start_0.labels, self.start_0.modes))

    def fit(self, items: DataFrame) -> ClusterModel:
        t = time.perf_counter()
        items = self._taken(items)
        first = self.start_0
        modes = self.start(items)
        labels = first.labels if first else co_located(self.problem.full_search(items, modes, None), "item_id", "labels", observe=_counts())
        row = observed(labels)
        trace = [(self.name, 0, time.perf_counter() - t + (first.seconds if first else 0), row["n"], row["n"] * self.k, float(self.k), float(row["cost"] or 0))]
        touched = None  # clusters that items have left or joined since the modes were made; at first all
        for i in range(1, self.max_iter + 1):
            t = time.perf_counter() - (first.mode_seconds if first and i == 1 else 0)
            last, modes = modes, first.modes if first and i == 1 else self._recounted(items, labels, touched, modes)
            new = self.problem.full_search(items, modes, labels).join(labels.select("item_id", F.col("cluster_id").alias("old")).hint("shuffle_hash"), "item_id")
            new = co_located(new, "item_id", "labels", observe=_moves())
            row = observed(new)
            _gone(*(x for x in (labels, last) if not self._lent(x)))
            labels, touched = new, _touched(new)
            _swept(items.sparkSession, row["moves"], trace[0][3])
            trace.append((self.name, i, time.perf_counter() - t, row["moves"], trace[0][3] * self.k, float(self.k), float(row["cost"] or 0)))
            if self.stop != "never" and (row["moves"] == 0 or self.stop == "cost" and trace[-1][6] >= trace[-2][6] and i > 1):
                break
        modes = self._framed(modes)
        files = (*(x for x in (labels, modes) if not self._lent(x)), items)
        return ClusterModel(labels.select("item_id", "cluster_id", "distance"), modes, trace, {"k": self.k, "seed": self.seed, "indexed": False}, self.problem, files=files)


@dataclass(frozen=True)
class ShortlistClustering(ExhaustiveClustering):
    """The accelerated loop: after one full pass, items meet only clusters that own an item of one of their buckets.

    refresh_after_seed: recompute modes before the first shortlist pass (else that pass can't move anything).
    seed_pass: "full" (exact), or "bucket_vote" (approximate, by its own name): a full search for a hash sample of
    1/``sample`` of the items, and for the others among the clusters of their buckets.
    update: "touched" recounts the clusters that items have left or joined, "full" all, "delta" adds the votes of moved items to those counted before.
    spread: deal the clusters of a bucket to many tasks before they are gathered, for buckets with a large share of the items.
    skip_clean: only items of changed buckets or changed candidate modes are looked at again; exact.
    """

    bands: int = 20
    rows: int = 5
    refresh: str = "bulk"  # bulk, blocked, immediate
    blocks: int = 1
    refresh_after_seed: bool = True
    seed_pass: str = "full"
    sample: int = 8
    update: str = "touched"
    skip_clean: bool = False
    spread: bool = False
    name: str = "shortlist"

    @classmethod
    def planned(cls, items: DataFrame, k: int, similarity: float = 0.3, members: int = 10, target: float = 0.95, **options) -> ShortlistClustering:
        """Bands, rows, form of the full search and dealing of hot buckets as the planner takes them for these items."""
        c = planner.choose(items, k, similarity, members, target)
        return cls(k, **{"bands": c.bands, "rows": c.rows, "spread": c.salts > 1, "problem": Categorical(form=c.form)} | options)

    def _holds(self) -> bool:
        return self.refresh == "bulk" and not self.skip_clean and self.update != "delta" and super()._holds()

    def _seed_pass(self, items: DataFrame, modes: DataFrame, rows: DataFrame) -> DataFrame:
        if self.seed_pass == "full":
            return self.problem.full_search(items, modes, None)
        drawn = md5_long(F.concat(F.lit(f"{self.seed}/"), F.col("item_id").cast("string"))) % self.sample == 0
        first = written(self.problem.full_search(items.where(drawn), modes, None), "sampled")
        rest = items.where(~drawn)
        known = index.label_index(rows, first)
        pairs = written(index.shortlist_pairs(rows.join(rest.select("item_id"), "item_id", "left_semi"), known), "voted")
        wide = rest.select("item_id", "tokens").join(pairs, "item_id").join(modes, "cluster_id")
        near = wide.groupBy("item_id").agg(F.min(F.struct(self.problem.distance(F.col("tokens"), F.col("mode")).alias("distance"), "cluster_id")).alias("x")).select("item_id", "x.cluster_id", "x.distance")
        alone = rest.join(pairs.select("item_id").distinct(), "item_id", "left_anti")
        return first.unionByName(near).unionByName(self.problem.full_search(alone, modes, None))

    def _keys(self, items: DataFrame) -> DataFrame:
        """item_id, keys of all bands."""
        if cells.is_packed(items):
            return index.packed_keys(items, self.problem.hash_family(self.bands * self.rows, self.seed), self.bands, self.rows)
        return self.problem.signatures(items, self.bands * self.rows, self.seed).select("item_id", index.band_keys(F.col("signature"), self.bands, self.rows).alias("keys"))

    def _pass(self, items: DataFrame, keys: DataFrame, entries: int | None, labels: DataFrame, modes: DataFrame) -> tuple[DataFrame, DataFrame]:
        """New labels (unwritten), and the index that they read."""
        packed = entries is not None and entries <= index.PACKED_KEYS
        found = index.open_buckets_packed(keys, labels) if packed else index.open_buckets(keys, labels, self.spread)
        open_ = written(found, "buckets", observe=assign.open_size())
        return self.problem.short_search(items, open_, labels, modes), open_

    def _blocked(self, items: DataFrame, rows: DataFrame, labels: DataFrame, modes: DataFrame, blocks: int) -> DataFrame:
        """One block after another; each reads the labels that the blocks before it have left."""
        block = md5_long(F.col("item_id").cast("string")) % blocks
        done = None
        for j in range(blocks):
            mine = items.where(block == j)
            now = labels
            if done is not None:
                now = labels.join(done.select("item_id"), "item_id", "left_anti").select("item_id", "cluster_id").unionByName(done.select("item_id", "cluster_id"))
            known = index.label_index(rows, now)
            pairs = index.shortlist_pairs(rows.where(block == j), known)
            part = assign.assign_pairs(mine, pairs, labels.where(block == j), modes, self.problem.distance)
            done = written(part if done is None else done.unionByName(part), "block")
        return done

    def _immediate(self, items: DataFrame, rows: DataFrame, labels: DataFrame, modes: DataFrame) -> DataFrame:
        """The one-by-one rule by item_id.  Each item waits for the one before, so a single task walks over all of them.

        It reads the members of each bucket's clusters, counted before, and then item after item: only the counts and the modes stay in
        memory, whatever the number of items.
        """
        n = items.count() if IMMEDIATE_ITEMS is not None else 0
        if IMMEDIATE_ITEMS is not None and n > IMMEDIATE_ITEMS:
            raise ValueError(f"{n} items are too many for one-by-one relabelling ({IMMEDIATE_ITEMS}); use refresh='blocked'")
        name = F.concat_ws("/", F.col("band").cast("string"), F.col("bucket").cast("string"))
        held = rows.groupBy("item_id").agg(F.collect_list(name).alias("buckets"))
        per = items.select("item_id", "tokens").join(labels.select("item_id", "cluster_id"), "item_id").join(held, "item_id", "left")
        per = per.select(F.lit(1).alias("kind"), "item_id", "tokens", "cluster_id", "buckets", F.lit(0).cast("long").alias("members"))
        none = F.lit(None).cast(items.schema["tokens"].dataType).alias("tokens")
        counts = index.label_index(rows, labels).select(F.lit(0).alias("kind"), F.lit(0).cast("long").alias("item_id"), none, "cluster_id", F.array(name).alias("buckets"), "members")
        table = {r.cluster_id: r["mode"] for r in modes.collect()}  # k modes

        def walk(batches):
            import pyarrow as pa

            where: dict[str, dict[int, int]] = {}
            for batch in batches:
                out = []
                for kind, i, tokens, c, bs, members in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                    bs = bs or []
                    if not kind:
                        where.setdefault(bs[0], {})[c] = members
                        continue
                    near = {c}.union(*(where[b] for b in bs))
                    d, _, best = min((sum(x != y for x, y in zip(tokens, table[x_], strict=True)), x_ != c, x_) for x_ in near)
                    if best != c:
                        for b in bs:
                            there = where[b]
                            there[c] -= 1
                            if not there[c]:
                                del there[c]
                            there[best] = there.get(best, 0) + 1
                    out.append((i, best, d, c, len(near)))
                kinds = (pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int32())
                columns = list(zip(*out, strict=True)) or [()] * 5
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(columns, kinds, strict=True)], names=["item_id", "cluster_id", "distance", "old", "candidates"])

        one = counts.unionByName(per).repartition(1).sortWithinPartitions("kind", "item_id")
        return one.mapInArrow(walk, "item_id long, cluster_id int, distance int, old int, candidates int")

    def fit(self, items: DataFrame) -> ClusterModel:
        t = time.perf_counter()
        items = self._taken(items)
        signed = self._keys(items)
        size = {"n": F.coalesce(F.sum(F.size("keys")), F.lit(0))}
        all_keys = co_located(signed.where("keys is not null"), "item_id", "all-keys", observe=size)  # a key a band: the minima themselves would take more room than the items
        met = index.keys_met_packed(all_keys, observed(all_keys)["n"])
        keys = co_located(index.keys_met(all_keys) if met is None else met, "item_id", "signatures", observe=size)
        forget(all_keys)
        entries = observed(keys)["n"]
        keyed = items.join(keys.hint("shuffle_hash"), "item_id", "left")  # both lie by item_id
        rows = index.from_signatures(self.problem.signatures(cells.unpacked(items), self.bands * self.rows, self.seed), self.bands, self.rows)
        if self.refresh != "bulk" or self.skip_clean or self.seed_pass != "full":
            rows = written(rows, "band-rows")
        first = self.start_0 if self.seed_pass == "full" and self.refresh_after_seed and self._holds() else None
        modes = self.start(items)
        labels = first.labels if first else co_located(self._seed_pass(items, modes, rows), "item_id", "labels", observe=_counts())
        row = observed(labels)
        n = row["n"]
        trace = [(self.name, 0, time.perf_counter() - t + (first.seconds if first else 0), n, n * self.k, float(self.k), float(row["cost"] or 0))]
        counted = written(centroids.votes(items, labels), "votes") if self.update == "delta" else None
        touched = None  # clusters that items have left or joined since the modes were made; at first all
        state = None  # for skip_clean: the labels of the pass before
        for i in range(1, self.max_iter + 1):
            t = time.perf_counter() - (first.mode_seconds if first and i == 1 else 0)
            old_modes = modes
            if i > 1 or self.refresh_after_seed:
                modes = first.modes if first and i == 1 else self._fresh(items, labels, counted, touched, modes)
            open_ = None
            if self.refresh == "immediate":
                new = self._immediate(items, rows, labels, modes)
            elif self.refresh == "blocked":
                new = self._blocked(items, rows, labels, modes, self.blocks)
            elif self.skip_clean and state is not None:
                new = self._dirty_pass(items, rows, labels, modes, old_modes, state)
            else:
                new, open_ = self._pass(keyed, keys, entries, labels, modes)
            new = co_located(new, "item_id", "labels", observe=_moves() | {"c": F.sum("candidates")})
            row = observed(new)
            if counted is not None and row["moves"]:
                moved = new.where("cluster_id <> old").select("item_id", F.col("old").alias("old_cluster"), F.col("cluster_id").alias("new_cluster"))
                delta = centroids.vote_delta(items.select("item_id", F.col("tokens").alias("t")).join(moved, "item_id"))
                before, counted = counted, written(centroids.summed_votes(counted.unionByName(delta)), "votes")
                forget(before)
            forget(open_)
            if self.update != "full":  # read off the labels, two numbers a moved item
                touched = _touched(new)
            if not self.skip_clean:
                _gone(*(x for x in (labels, None if old_modes is modes else old_modes) if not self._lent(x)))
            state = (labels, new)
            labels = new
            _swept(items.sparkSession, row["moves"], n)
            trace.append((self.name, i, time.perf_counter() - t, row["moves"], row["c"] or 0, (row["c"] or 0) / max(n, 1), float(row["cost"] or 0)))
            if self.stop == "never":
                continue
            if row["moves"] == 0 and (i > 1 or self.refresh_after_seed) or self.stop == "cost" and i > 1 and trace[-1][6] >= trace[-2][6]:
                break
            if row["moves"] == 0 and not self.refresh_after_seed:
                break  # with unchanged modes the first pass can't move anything
        settings = {x: y for x, y in asdict(replace(self, problem=None, modes_0=None, start_0=None)).items() if x not in ("problem", "modes_0", "start_0")} | {"indexed": True}
        modes = self._framed(modes)
        files = (*(x for x in (labels, modes) if not self._lent(x)), items, keys, rows)
        return ClusterModel(labels.select("item_id", "cluster_id", "distance"), modes, trace, settings, self.problem, rows, files)

    def _fresh(self, items: DataFrame, labels: DataFrame, counted: DataFrame | None, touched: DataFrame | None, modes: DataFrame) -> DataFrame:
        """New modes, written; the clusters that have changed are counted again, at least."""
        if counted is not None:
            few = touched if touched is None or 4 * self.k > assign.BROADCAST_BYTES else F.broadcast(touched)  # k numbers at most
            now = counted if touched is None else counted.join(few, "cluster_id", "left_semi")
            return self.saved(centroids.kept_when_empty(centroids.modes_from_votes(now), modes))
        return self._recounted(items, labels, touched, modes)

    def _dirty_pass(self, items: DataFrame, rows: DataFrame, labels: DataFrame, modes: DataFrame, old_modes: DataFrame, state: tuple) -> DataFrame:
        """An item's best cluster can change only if a label in its buckets changed or one of its candidates' modes did."""
        before, last = state
        changed = modes.join(old_modes.withColumnRenamed("mode", "was"), "cluster_id").where(~F.col("mode").eqNullSafe(F.col("was"))).select("cluster_id")
        moved = last.where("cluster_id <> old").select("item_id")
        hot = rows.join(moved, "item_id", "left_semi").select("band", "bucket").distinct()
        by_label = rows.join(hot, ["band", "bucket"], "left_semi").select("item_id")
        pairs_now = index.label_index(rows, labels)
        by_mode = rows.join(pairs_now.join(changed, "cluster_id", "left_semi").select("band", "bucket").distinct(), ["band", "bucket"], "left_semi").select("item_id")
        own_mode = labels.join(changed, "cluster_id", "left_semi").select("item_id")
        dirty = written(by_label.unionByName(by_mode).unionByName(own_mode).unionByName(moved).distinct(), "dirty")
        clean = last.join(dirty, "item_id", "left_anti").select("item_id", "cluster_id", "distance", F.col("cluster_id").alias("old"), "candidates")
        mine = rows.join(dirty, "item_id", "left_semi")
        part = assign.assign_pairs(items.join(dirty, "item_id", "left_semi"), index.shortlist_pairs(mine, pairs_now), labels.join(dirty, "item_id", "left_semi"), modes, self.problem.distance)
        return clean.unionByName(part)
