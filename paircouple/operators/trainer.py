"""Joint training of word vectors on windows of text and on mined pairs.

Rounds take the place of threads that share memory. In a round every logical shard starts from the
same vectors, takes its slice of the generic steps, between them the pair steps that each source is
due, and gives back what it changed; changes of a row are averaged over the shards that touched it.
A row that few shards touch is so not watered down, and a row that all touch does not run away.
Slices hold about so many words of text, so tasks grow in number with the text and not in size (at most TOGETHER slices); a
task streams its slice and holds vectors and pairs alone. Shards depend on ids alone, so the result
is the same for any number of executors.

While a replica of all vectors is small it is broadcast, checked against REPLICA_BYTES; beyond that
('blocked') each shard is joined with the rows that its words, pairs and draws need, and no task and
not the driver holds more. Both modes take the same steps and give the same vectors.

Vectors live in the shared folder between rounds.
"""

from __future__ import annotations

import dataclasses
import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import scratch
from ..functions import numbers
from . import corpus, kernel, objective, pairs

#: Bytes of vectors (two matrices of float32) that the driver may send to every task; beyond them training is blocked.
REPLICA_BYTES = 1 << 28
#: Pairs of one slice.
SLICE_PAIRS = 2_000_000
#: Shards that one task trains one after the other, at most, and tasks of a round from which they are; it sends their changes as one.
TOGETHER, TASKS = 8, 32


@dataclasses.dataclass(frozen=True)
class Config:
    dim: int = 100
    window: int = 8
    min_count: int = 5
    negatives: int = 10
    passes: int = 3
    base_rate: float = 0.050
    rates: dict[str, float] = dataclasses.field(default_factory=dict)
    ratios: dict[str, float] = dataclasses.field(default_factory=dict)
    decay: str = "linear"
    #: 'cbow_done': pairs by ratio until the text ends; 'fixed_iters': each pair pair_iters times, whatever the ratio.
    until: str = "cbow_done"
    pair_iters: int = 1
    power: float = 0.75
    batch: int = 128
    #: Slices of a round; without a number, as many as slices of slice_words words need.
    shards: int | None = None
    slice_words: int = 5_000_000
    #: Shards that start from the same vectors: a text of more slices is given more rounds.
    most_shards: int = 4096
    rounds_per_pass: int = 4
    seed: int = 42
    #: 'cbow', 'skipgram', 'ranking' (windows by margin) or 'typed' (encoded text is word, context, word, context ...).
    arch: str = "cbow"
    margin: float = 1.0
    #: Error of a window's mean to each neighbour: 'whole', or its exact part of the gradient, 'mean'.
    share: str = "whole"
    #: Vectors of a pair's second word: 'input', as both ends have one kind of vector, or 'in_out'.
    tie: str = "input"
    #: Negatives of pairs: drawn like those of windows ('powered') or evenly ('uniform').
    pair_noise: str = "powered"
    #: Words drawn for a shard and round, from which mini-batches draw.
    pool: int = 1 << 16
    #: 'local' (vectors broadcast), 'blocked' (joined), or by size.
    mode: str = "auto"


def preset(kind: str, **changes) -> Config:
    """'cbow', 'gloss_synonym' or 'lists': 20 threads of windows to 4 of definitions and 1 of synonyms, or to 4 of lists."""
    base = {"cbow": {}, "gloss_synonym": {"rates": {"gloss": 0.020, "synonym": 0.020}, "ratios": {"gloss": 0.20, "synonym": 0.05}}, "lists": {"rates": {"list": 0.040}, "ratios": {"list": 0.20}}}[kind]
    return dataclasses.replace(Config(min_count=50, **base), **changes)


def with_relations(vocab: DataFrame, triples: DataFrame) -> DataFrame:
    """The vocabulary and, behind it, the relations of the triples: words of no occurrence, which are never drawn."""
    names = triples.select(F.col("rel").alias("word")).distinct().join(vocab.select("word"), "word", "left_anti")
    first = vocab.agg(F.coalesce(F.max("word_id") + 1, F.lit(0)).alias("first"))
    ranked = corpus.dense_ids(names, [F.asc("word")], "at")
    return vocab.select("word", "word_id", "n").unionByName(ranked.join(F.broadcast(first)).select("word", (F.col("first") + F.col("at")).cast("long").alias("word_id"), F.lit(0).cast("long").alias("n")))


STATE = "word_id long, vec binary, out binary, count long, norm double, stats binary"
CHANGES = "word_id long, shard int, vec binary, out binary, touched int, touched_out int, count long, stats binary"


def _matrix(column: pa.Array, dim: int) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.float32).reshape(-1, dim)


def _rows(m: np.ndarray) -> pa.Array:
    return pa.array([r.tobytes() for r in np.ascontiguousarray(m, np.float32)], pa.binary())


def _packed(df: DataFrame, dim: int) -> DataFrame:
    """word_id, vec, out (arrays of floats), count as a state."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            m = [b.column(c).flatten().to_numpy(zero_copy_only=False).astype(np.float32).reshape(-1, dim) for c in ("vec", "out")]
            yield pa.RecordBatch.from_arrays([b.column("word_id"), _rows(m[0]), _rows(m[1]), b.column("count"), pa.array(np.linalg.norm(m[0], axis=1), pa.float64()), pa.nulls(len(m[0]), pa.binary())], ["word_id", "vec", "out", "count", "norm", "stats"])

    return df.select("word_id", "vec", "out", "count").mapInArrow(run, STATE)


def _unpacked(state: DataFrame) -> DataFrame:
    """word_id, vec, out as arrays of floats."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = [pa.array([np.frombuffer(x, np.float32) for x in b.column(c).to_pylist()], pa.list_(pa.float32())) for c in ("vec", "out")]
            yield pa.RecordBatch.from_arrays([b.column("word_id"), *out], ["word_id", "vec", "out"])

    return state.filter("word_id >= 0").select("word_id", "vec", "out").mapInArrow(run, "word_id long, vec array<float>, out array<float>")


class Model:
    """Vectors, their vocabulary, and a log: for each round its rate, steps, mean losses by source ('' is the text) and seconds."""

    def __init__(self, state: DataFrame, vocab: DataFrame, log: list[dict]) -> None:
        self.state, self.vocab, self.log = _unpacked(state), vocab, log
        self.frame = self.state.select("word_id", "vec")

    def both(self) -> DataFrame:
        """word, vec, out: what a warm start needs."""
        return self.state.join(self.vocab.select("word", "word_id"), "word_id").select("word", "vec", "out")

    def vectors(self) -> DataFrame:
        """word, word_id, vec."""
        return self.frame.join(self.vocab.select("word", "word_id"), "word_id").select("word", "word_id", "vec")

    def save(self, path: str) -> None:
        self.vectors().write.mode("overwrite").parquet(path)

    def transform(self, docs: DataFrame) -> DataFrame:
        """doc_id, vec: the mean of the vectors of a document's words."""
        long = corpus.tokens(docs).join(self.vectors().select("word", "vec"), "word").select("doc_id", F.posexplode("vec").alias("d", "x"))
        means = long.groupBy("doc_id", "d").agg(F.avg("x").alias("x"))
        return means.groupBy("doc_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("d", "x"))), lambda s: s["x"]).alias("vec"))

    def history(self) -> DataFrame:
        """round, source, rate, steps, mean_loss: what each round saw of the text and of each source."""
        rows = [(x["round"], s or "text", float(x["rates"][s]), int(x["steps"][s]), x["loss"][s]) for x in self.log for s in x["steps"]]
        return self.vocab.sparkSession.createDataFrame(rows, "round int, source string, rate double, steps long, mean_loss double")

    def cost(self) -> DataFrame:
        """round, targets, pair_steps, dot_products, seconds, targets_per_second."""
        rows = [(x["round"], x["steps"][""], sum(v for k, v in x["steps"].items() if k), x["dots"], x["seconds"], x["steps"][""] / x["seconds"]) for x in self.log]
        return self.vocab.sparkSession.createDataFrame(rows, "round int, targets long, pair_steps long, dot_products long, seconds double, targets_per_second double")


def fit_joint(docs: DataFrame, sources: dict[str, DataFrame] | None = None, cfg: Config = Config(), vocab: DataFrame | None = None, text: DataFrame | None = None, start: DataFrame | None = None, run_dir: str | None = None) -> Model:
    """sources: name -> pairs of words (wt, wr), or triples (wt, rel, wr) whose relations are in the vocabulary.

    Pairs of a word with itself are left out. A source of rate 0 is left out, draws and all, so rate 0 is the
    baseline to the bit. ``text`` (doc_id, ids) takes the place of the encoded documents. ``start`` (word, vec,
    out) is a warm start: words it lacks begin as they would without it. With ``run_dir`` each round stays there,
    and a run that was cut off goes on after its last whole round; it must be called with the same arguments.
    """
    spark = docs.sparkSession
    live = sorted(n for n in (sources or {}) if cfg.rates.get(n, 0.0) > 0 and cfg.ratios.get(n, 0.0) > 0)
    vocab, _ = scratch.written(corpus.vocabulary(docs, cfg.min_count) if vocab is None else vocab, "vocabulary")
    size, drawable, total = vocab.agg(F.count(F.lit(1)), F.count(F.when(F.col("n") > 0, 1)), F.coalesce(F.sum("n"), F.lit(0))).first()
    mode = cfg.mode if cfg.mode != "auto" else "local" if size * cfg.dim * 8 <= REPLICA_BYTES else "blocked"
    if mode == "local" and size * cfg.dim * 8 > REPLICA_BYTES:
        raise ValueError(f"{size} words of {cfg.dim} dimensions exceed a replica of {REPLICA_BYTES} bytes: take mode 'blocked'")
    mined, many, triples, paths = None, 0, False, []
    if live:
        mined, path = scratch.written(_mined({n: sources[n] for n in live}, vocab), "pairs")
        paths.append(path)
        many, triples = mined.agg(F.coalesce(F.sum("times"), F.lit(0))).first()[0], "rel" in mined.columns
    per_pass = max(cfg.rounds_per_pass, -(-total // (cfg.slice_words * cfg.most_shards)))
    shards = cfg.shards or max(1, -(-total // (per_pass * cfg.slice_words)), -(-many // (per_pass * SLICE_PAIRS)))
    slices = shards * per_pass
    work, work_path = _sliced(corpus.encoded(docs, vocab) if text is None else text, mined, triples, slices, shards)
    paths.append(work_path)
    begin = vocab.select("word", "word_id", numbers.initial(F.col("word_id"), cfg.dim).cast("array<float>").alias("vec"), F.array_repeat(F.lit(0.0).cast("float"), cfg.dim).alias("out"), F.col("n").alias("count"))
    if start is not None:
        held = start.select("word", F.col("vec").cast("array<float>").alias("v0"), F.col("out").cast("array<float>").alias("o0"))
        begin = begin.join(held, "word", "left").withColumns({"vec": F.coalesce("v0", "vec"), "out": F.coalesce("o0", "out")}).drop("v0", "o0")
    rounds, first = cfg.passes * per_pass, 0
    if run_dir:
        first = max((r for r in range(rounds + 1) if scratch.exists(spark, f"{run_dir}/vectors-{r}/_SUCCESS")), default=0)
    if first:
        state, state_path = spark.read.schema(STATE).parquet(f"{run_dir}/vectors-{first}"), None
    else:
        state, state_path = scratch.written(_packed(begin, cfg.dim), "vectors-0")
    ranges = None
    if mode == "blocked":
        ranges, path = scratch.written(objective.noise_ranges(vocab.filter("n > 0"), cfg.power), "noise")
        paths.append(path)
    log: list[dict] = []
    for r in range(first, rounds):
        began = time.time()
        scale = max(1 - r / rounds, 1e-4) if cfg.decay == "linear" else 1.0
        rows = work.filter(F.col("part") == r % per_pass).drop("part")
        plan = _Round(cfg, size, drawable, r, rounds, shards, {n: cfg.rates[n] for n in live})
        if mode == "blocked":
            changed, sent, held = plan.joined(rows, state, ranges)
        else:
            changed, sent, held = plan.replicated(rows, state)
        new = _merged(changed, state, cfg.dim)
        path = f"{run_dir}/vectors-{r + 1}" if run_dir else scratch.new_path(spark, f"vectors-{r + 1}")
        new.write.mode("overwrite").parquet(path)
        state = spark.read.schema(STATE).parquet(path)
        if sent is not None:
            sent.destroy()
        if held:
            scratch.dropped(spark, held)
        largest, stats = state.agg(F.max("norm"), F.max("stats")).first()
        log.append(_logged(r, cfg, live, scale, largest, stats, time.time() - began))
        if largest is not None and not largest < 1e3:
            raise ValueError(f"the vectors diverge in round {r}: largest norm {largest}")
        if state_path and not run_dir:
            scratch.dropped(spark, state_path)
        state_path = path
    scratch.dropped(spark, *paths)
    return Model(state, vocab, log)


def _logged(r: int, cfg: Config, live: list[str], scale: float, largest: float | None, stats: bytes | None, seconds: float) -> dict:
    got = np.frombuffer(stats, np.float64).reshape(-1, 2) if stats else np.zeros((1 + len(live), 2))
    names = ["", *live]
    steps = {n: int(x[0]) for n, x in zip(names, got, strict=True)}
    loss = {n: float(x[1] / x[0]) if x[0] else None for n, x in zip(names, got, strict=True)}
    rates = {"": cfg.base_rate * scale} | {n: cfg.rates[n] * scale for n in live}
    return {"round": r, "rate": cfg.base_rate * scale, "rates": rates, "steps": steps, "loss": loss, "targets": steps[""], "dots": sum(steps.values()) * (1 + cfg.negatives), "largest_norm": largest, "seconds": seconds}


def _mined(sources: dict[str, DataFrame], vocab: DataFrame) -> DataFrame:
    """source, wt, wr (ids), times, and rel where a source has relations; each pair once."""
    known = pairs.encoded(pairs.mixed({n: p.select("wt", "wr", *[c for c in ("rel",) if c in p.columns]) for n, p in sources.items()}), vocab).filter("wt <> wr")
    if "rel" in known.columns:
        ids = vocab.select(F.col("word").alias("rel"), F.col("word_id").alias("rel_id"))
        known = known.join(ids, "rel", "left").filter("rel IS NULL OR rel_id IS NOT NULL").withColumn("rel", F.col("rel_id")).drop("rel_id")
    return known.groupBy("source", "wt", "wr", *[c for c in ("rel",) if c in known.columns]).agg(F.count(F.lit(1)).alias("times"))


#: Kinds of rows that a shard is sent, in their order.
HEAD, POOL, VECTOR, PAIR, TEXT = range(5)


def _sliced(text: DataFrame, mined: DataFrame | None, triples: bool, slices: int, shards: int) -> tuple[DataFrame, str]:
    """part, shard, kind, source, at, times, ids: text and pairs of each round and shard, and how many words its text has."""
    spark = text.sparkSession
    own = text.filter(F.size("ids") > 1).select(F.pmod(numbers.draw("slice", F.col("doc_id")), F.lit(slices)).cast("int").alias("slice"), F.lit(TEXT).alias("kind"), F.lit("").alias("source"), F.col("doc_id").cast("long").alias("at"), F.lit(1).cast("long").alias("times"), F.col("ids").cast("array<int>").alias("ids"))
    own, path = scratch.written(own.repartition(slices, "slice"), "train-text")
    heads = own.groupBy("slice").agg(F.sum(F.size("ids")).alias("at")).select("slice", F.lit(HEAD).alias("kind"), F.lit("").alias("source"), "at", F.lit(1).cast("long").alias("times"), F.lit(None).cast("array<int>").alias("ids"))
    rows = own.unionByName(heads)
    if mined is not None:
        # Copies of a pair are dealt out evenly, so that a pair which is everywhere is no slice by itself.
        ids = F.array_compact(F.array("wt", "rel", "wr")) if triples else F.array("wt", "wr")
        j = F.explode(F.sequence(F.lit(0).cast("long"), F.least("times", F.lit(slices)) - 1)).alias("j")
        key = numbers.draw("pair", F.col("source"), F.col("wt"), F.col("wr"))
        dealt = mined.select("source", key.alias("key"), ids.cast("array<int>").alias("ids"), "times", j)
        share = F.floor(F.col("times") / slices) + (F.col("j") < F.col("times") % slices).cast("long")
        rows = rows.unionByName(dealt.select(F.pmod(F.col("key") + F.col("j"), F.lit(slices)).cast("int").alias("slice"), F.lit(PAIR).alias("kind"), "source", F.lit(0).cast("long").alias("at"), share.alias("times"), "ids"))
    rows = rows.select(F.floor(F.col("slice") / shards).cast("int").alias("part"), (F.col("slice") % shards).alias("shard"), "kind", "source", "at", "times", "ids")
    done = scratch.new_path(spark, "train-work")
    rows.repartition(slices, "part", "shard").write.partitionBy("part").parquet(done)
    scratch.dropped(spark, path)
    return spark.read.schema(rows.schema).parquet(done), done


class _Round:
    """One round: where its shards get their vectors, and what they send back."""

    def __init__(self, cfg: Config, size: int, drawable: int, r: int, rounds: int, shards: int, rates: dict[str, float]) -> None:
        self.cfg, self.size, self.drawable, self.r, self.rounds, self.shards, self.rates = cfg, size, drawable, r, rounds, shards, rates

    def _draws(self, shard: int) -> tuple[np.ndarray, np.ndarray]:
        """Places in [0, 1) of a shard's pool, and its words drawn evenly."""
        draw = np.random.default_rng([self.cfg.seed + 3, self.r, shard])
        return draw.random(self.cfg.pool), draw.integers(0, max(self.drawable, 1), self.cfg.pool)

    def replicated(self, rows: DataFrame, state: DataFrame):
        """The driver, which holds one replica of a checked size, sends it to every executor once."""
        spark, dim = rows.sparkSession, self.cfg.dim
        held = state.filter("word_id >= 0").select("word_id", "vec", "out", "count").toArrow().sort_by("word_id")
        upto = np.cumsum(held["count"].to_numpy().astype(np.float64) ** self.cfg.power * (held["count"].to_numpy() > 0))
        sent = spark.sparkContext.broadcast((_matrix(held["vec"].combine_chunks(), dim), _matrix(held["out"].combine_chunks(), dim), upto / max(upto[-1], 1e-300) if len(upto) else upto))
        draws, trained, size = self._draws, self._trained, self.size

        def start(shard: int, own: dict):
            w, o, upto = sent.value
            u, even = draws(shard)
            return None, w, o, np.minimum(np.searchsorted(upto, u, "right"), size - 1), even

        blank = rows.withColumns({"vec": F.lit(None).cast("binary"), "out": F.lit(None).cast("binary")})
        return self._run(blank, trained, start), sent, None

    def joined(self, rows: DataFrame, state: DataFrame, ranges: DataFrame):
        """Each shard is sent the vectors of its words, its pairs and its draws."""
        spark, cfg, draws, dim = rows.sparkSession, self.cfg, self._draws, self.cfg.dim

        def drawn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for shard in b.column("id").to_pylist():
                    u, even = draws(shard)
                    n = len(u)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(n, shard, np.int32)), pa.array(np.arange(n, dtype=np.int64)), pa.array(u), pa.array(even.astype(np.int64))], ["shard", "j", "u", "even"])

        asked = spark.range(self.shards).mapInArrow(drawn, "shard int, j long, u double, even long")
        bins = max(256, self.size // 64)
        met = objective.in_ranges(asked, ranges, bins).select("shard", "j", F.col("word_id").cast("int").alias("word"), F.col("even").cast("int").alias("even"))
        one = lambda name, col: met.groupBy("shard").agg(F.transform(F.array_sort(F.collect_list(F.struct("j", col))), lambda s: s[col]).alias("ids")).select("shard", F.lit(POOL).alias("kind"), F.lit(name).alias("source"), F.lit(0).cast("long").alias("at"), F.lit(1).cast("long").alias("times"), "ids")
        rows, path = scratch.written(rows.unionByName(one("pool", "word")).unionByName(one("even", "even")), "round-work")
        needed = rows.filter("ids IS NOT NULL").select("shard", F.explode("ids").alias("word")).distinct().withColumn("word_id", F.col("word").cast("long"))
        vectors = needed.join(state.select("word_id", "vec", "out").hint("merge"), "word_id").select("shard", F.lit(VECTOR).alias("kind"), F.lit("").alias("source"), F.col("word_id").alias("at"), F.lit(1).cast("long").alias("times"), F.lit(None).cast("array<int>").alias("ids"), "vec", "out")
        all_ = rows.withColumns({"vec": F.lit(None).cast("binary"), "out": F.lit(None).cast("binary")}).unionByName(vectors)

        def start(shard: int, own: dict):
            at = np.concatenate(own["at"])
            local = lambda x: np.searchsorted(at, x)
            return local, np.concatenate(own["vec"]), np.concatenate(own["out"]), local(own["pool"]), local(own["even"])

        return self._run(all_, self._trained, start), None, path

    def _run(self, rows: DataFrame, trained, start) -> DataFrame:
        names = ["shard", "kind", "source", "at", "times", "ids", "vec", "out"]
        # A task has one shard, or a few of many, by their numbers alone; its rows come in an order that follows from ids.
        each = max(1, min(TOGETHER, self.shards // TASKS))
        placed = rows.select(*names).repartitionById(-(-self.shards // each), F.floor(F.col("shard") / each).cast("int")).sortWithinPartitions("shard", "kind", "source", "at", "ids")
        return placed.mapInArrow(lambda batches: trained(batches, start), CHANGES)

    def _trained(self, batches: Iterator[pa.RecordBatch], start) -> Iterator[pa.RecordBatch]:
        dim, now, own, changes = self.cfg.dim, None, {}, []
        cfg, names = self.cfg, sorted(self.rates)

        def ready():
            """The shard's work begins when its text does, or ends without any."""
            if own.get("work") is None:
                local, w, o, pool, even = start(now, own)
                mined = {n: np.concatenate(own[n]) if own.get(n) else np.empty((0, 2), np.int64) for n in names}
                mined = {n: p if local is None else local(p) for n, p in mined.items()}
                own.update(local=local, w=w, o=o, work=kernel.Shard(w.copy(), o.copy(), cfg, pool, even, self.r, self.rounds, now, own["targets"], mined, self.rates))
            return own["work"]

        def finished() -> Iterator[pa.RecordBatch]:
            work = ready()
            work.finish()
            dw, do = work.w - own["w"], work.o - own["o"]
            on, on_out = (dw != 0).any(axis=1), (do != 0).any(axis=1)
            at = np.flatnonzero(on | on_out)
            ids = at if own["local"] is None else np.concatenate(own["at"])[at]
            changes.append(_together(changes.pop() if changes else None, [ids.astype(np.int64), dw[at], do[at], on[at].astype(np.int32), on_out[at].astype(np.int32)]))
            stats = np.array([[work.steps[n], work.lost[n]] for n in ["", *names]], np.float64).tobytes()
            yield pa.RecordBatch.from_arrays([pa.array([-1], pa.int64()), pa.array([now], pa.int32()), pa.nulls(1, pa.binary()), pa.nulls(1, pa.binary()), pa.array([0], pa.int32()), pa.array([0], pa.int32()), pa.nulls(1, pa.int64()), pa.array([stats], pa.binary())], [f.split()[0] for f in CHANGES.split(", ")])

        for b in batches:
            if not len(b):
                continue
            shards, kinds = b.column("shard").to_numpy(), b.column("kind").to_numpy()
            sources = np.array(b.column("source").to_pylist(), object)
            edges = np.flatnonzero((shards[1:] != shards[:-1]) | (kinds[1:] != kinds[:-1]) | (sources[1:] != sources[:-1])) + 1
            cuts = [0, *edges.tolist(), len(b)]
            lists = b.column("ids")
            places, flat = lists.offsets.to_numpy(), lists.values.to_numpy(zero_copy_only=False)
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                if now is not None and now != shards[lo]:
                    yield from finished()
                    own = {}
                if now != shards[lo] or not own:
                    now, own = int(shards[lo]), {"targets": 0}
                kind, name = kinds[lo], sources[lo]
                run = flat[places[lo] : places[hi]]
                if kind == HEAD:
                    own["targets"] = int(b.column("at")[lo].as_py())
                elif kind == POOL:
                    own[name] = run.astype(np.int64)
                elif kind == VECTOR:
                    own.setdefault("at", []).append(b.column("at").to_numpy()[lo:hi])
                    for c in ("vec", "out"):
                        own.setdefault(c, []).append(_matrix(b.column(c)[lo:hi], dim))
                elif kind == PAIR:
                    width = int(places[lo + 1] - places[lo])
                    own.setdefault(name, []).append(np.repeat(run.reshape(-1, width).astype(np.int64), b.column("times").to_numpy()[lo:hi], axis=0))
                else:
                    work = ready()
                    for i in range(lo, hi):
                        ids = flat[places[i] : places[i + 1]].astype(np.int64)
                        work.take(ids if own["local"] is None else own["local"](ids))
        if now is not None:
            yield from finished()
            ids, dw, do, on, on_out = changes.pop()
            for lo in range(0, len(ids), 16_384):
                k = slice(lo, lo + 16_384)
                n = len(ids[k])
                yield pa.RecordBatch.from_arrays([pa.array(ids[k]), pa.array(np.full(n, now, np.int32)), _rows(dw[k]), _rows(do[k]), pa.array(on[k]), pa.array(on_out[k]), pa.nulls(n, pa.int64()), pa.nulls(n, pa.binary())], [f.split()[0] for f in CHANGES.split(", ")])


def _together(held: list[np.ndarray] | None, new: list[np.ndarray]) -> list[np.ndarray]:
    """Ids in order and the sums of what two shards, or more, changed: vectors, and how many shards touched each."""
    if held is None:
        return new
    ids = np.union1d(held[0], new[0])
    a, b, out = np.searchsorted(ids, held[0]), np.searchsorted(ids, new[0]), [ids]
    for x, y in zip(held[1:], new[1:], strict=True):
        m = np.zeros((len(ids), *x.shape[1:]), x.dtype)
        m[a] = x
        m[b] += y
        out.append(m)
    return out


def _merged(changed: DataFrame, state: DataFrame, dim: int) -> DataFrame:
    """The state after a round: each row and the mean of its changes over the shards that touched it, as one stream of sorted rows."""
    names = [f.split()[0] for f in CHANGES.split(", ")]
    base = state.filter("word_id >= 0").select("word_id", F.lit(-1).alias("shard"), "vec", "out", F.lit(0).alias("touched"), F.lit(0).alias("touched_out"), "count", F.lit(None).cast("binary").alias("stats"))
    rows = base.unionByName(changed).repartition("word_id").sortWithinPartitions("word_id", "shard")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest, stats = None, None

        def closed(t: pa.Table) -> pa.RecordBatch:
            ids = t["word_id"].to_numpy()
            first = np.flatnonzero(np.r_[True, ids[1:] != ids[:-1]])
            out = []
            for c, touched in (("vec", "touched"), ("out", "touched_out")):
                m = _matrix(t[c].combine_chunks(), dim)
                n = np.maximum(np.add.reduceat(t[touched].to_numpy().astype(np.int64), first), 1)[:, None]
                own = m[first].astype(np.float64)
                out.append((own + (np.add.reduceat(m.astype(np.float64), first, axis=0) - own) / n).astype(np.float32))
            return pa.RecordBatch.from_arrays([pa.array(ids[first]), _rows(out[0]), _rows(out[1]), t["count"].combine_chunks().take(pa.array(first)), pa.array(np.linalg.norm(out[0].astype(np.float64), axis=1)), pa.nulls(len(first), pa.binary())], ["word_id", "vec", "out", "count", "norm", "stats"])

        for b in batches:
            t = pa.Table.from_batches([b]).select(names)
            for s in t.filter(pa.compute.equal(t["word_id"], -1))["stats"].to_pylist():
                x = np.frombuffer(s, np.float64)
                stats = x if stats is None else stats + x
            t = t.filter(pa.compute.greater_equal(t["word_id"], 0))
            if rest is not None:
                t = pa.concat_tables([rest, t])
            if not len(t):
                continue
            ids = t["word_id"].to_numpy()
            last = int(np.searchsorted(ids, ids[-1]))
            if last:
                yield closed(t.slice(0, last))
            rest = t.slice(last)
        if rest is not None and len(rest):
            yield closed(rest)
        if stats is not None:
            yield pa.RecordBatch.from_arrays([pa.array([-1], pa.int64()), pa.nulls(1, pa.binary()), pa.nulls(1, pa.binary()), pa.nulls(1, pa.int64()), pa.nulls(1, pa.float64()), pa.array([stats.tobytes()], pa.binary())], ["word_id", "vec", "out", "count", "norm", "stats"])

    return rows.select(*names).mapInArrow(run, STATE)


def fit_cbow(docs: DataFrame, cfg: Config = Config(), vocab: DataFrame | None = None) -> Model:
    """The baseline: windows alone."""
    return fit_joint(docs, {}, cfg, vocab)


def fit_skipgram(docs: DataFrame, cfg: Config = Config(), vocab: DataFrame | None = None) -> Model:
    return fit_joint(docs, {}, dataclasses.replace(cfg, arch="skipgram"), vocab)
