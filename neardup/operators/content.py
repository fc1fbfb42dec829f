"""Classifiers that find the content blocks of a page.

Sequence models label all blocks of a page together (linear-chain CRF), independent ones
each block alone. Both are fitted on all annotated pages: tasks sum a chain's gradient over
hashed features, written once. Applying a model is one narrow pass in which a
page's blocks travel together.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import reduce
from math import ceil

import numpy as np
import pyarrow as pa
from pyspark.ml import Pipeline
from pyspark.ml.classification import LogisticRegression, RandomForestClassifier
from pyspark.ml.feature import HashingTF, VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import Column, DataFrame, Window as W, functions as F

from neardup.functions import chain
from neardup.functions.optim import minimise_each
from neardup.session import at_once, discard, persist_table, release

TABLE = 1 << 15
#: Features that a task should sum over in one step of a fit, and parts at most: each sends its sums to the driver, 0.26 MB a model.
PART, PARTS = 1 << 20, 24
#: Function words of four languages. Fixed values.
STOP_WORDS = (
    "the of and to in a is that it for was on as be with by this are at or from an und der die das in den von zu mit sich des auf für ist im dem nicht ein eine als auch es an "
    "de la le et les des en un une du dans que est pour qui par sur au pas plus el los las del y se por con no para su al lo como más o pero sus"
).split()


def nonstop_share(tokens: Column, stop: list[str] = STOP_WORDS) -> Column:
    """Share of words that are not function words."""
    words = F.array(*[F.lit(w) for w in sorted(set(stop))])
    return F.try_divide(F.size(F.filter(tokens, lambda t: ~F.array_contains(words, t))), F.size(tokens))


def entity_count(raw: Column) -> Column:
    """Runs of capitalised words that do not begin a sentence: a stand-in for named entities."""
    return F.size(F.regexp_extract_all(raw, F.lit(r"[\p{Ll},;:] (\p{Lu}\p{Ll}+(?: \p{Lu}\p{Ll}+)*)"), F.lit(1)))


def block_features(blocks: DataFrame) -> DataFrame:
    """Numeric features of each block, beside its words and tags."""
    return blocks.withColumns({
        "anchor_share": F.try_divide("anchor_tokens", "n_tokens"), "nonstop": nonstop_share(F.col("tokens")),
        "entities": entity_count(F.col("raw")), "marks": F.try_divide(F.length(F.regexp_replace("raw", r"[^.,;:!?]", "")), F.length("raw")),
    })


def sequences(blocks: DataFrame) -> DataFrame:
    """A row for each page: its blocks in order as an array of structs."""
    cols = ["block_no", "tokens", "n_tokens", "anchor_share", "nonstop", "entities", "marks", "tag_before", "tag_after", "is_content"]
    return block_features(blocks).groupBy("page_id").agg(F.array_sort(F.collect_list(F.struct(*cols))).alias("blocks"))


def names_of(b: dict, i: int, n: int, features: str) -> list[str]:
    words = [f"w={w}" for w in set(b["tokens"])]
    if features == "words":
        return words
    step = lambda name, x, cuts: f"{name}>{sum(x > c for c in cuts)}"
    rich = [
        step("len", b["n_tokens"], (1, 2, 4, 8, 12, 20, 40, 80)), step("anchor", b["anchor_share"] or 0, (0, 0.3, 0.6, 0.9)), step("nonstop", b["nonstop"] or 0, (0.3, 0.5, 0.7, 0.9)),
        step("entities", b["entities"], (0, 1, 3)), step("marks", b["marks"] or 0, (0, 0.01, 0.03)), f"before={b['tag_before']}", f"after={b['tag_after']}",
        f"tags={b['tag_before']}|{b['tag_after']}", "first" if i == 0 else "", "last" if i == n - 1 else "", step("place", i / n, (0.1, 0.3, 0.5, 0.7, 0.9)),
    ]
    return words + [x for x in rich if x]


def hashed(seqs: list[list[dict]], features: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(block of each feature, hashed feature, lengths)."""
    owner, code, at = [], [], 0
    for blocks in seqs:
        for i, b in enumerate(blocks):
            f = names_of(b, i, len(blocks), features)
            owner += [at] * len(f)
            code += [zlib.crc32(x.encode()) % TABLE for x in f]
            at += 1
    return np.array(owner, np.int64), np.array(code, np.int64), np.array([len(s) for s in seqs], np.int64)


def scores_of(weights: np.ndarray, owner: np.ndarray, code: np.ndarray, n: int) -> np.ndarray:
    return np.stack([np.bincount(owner, weights[code, c], n) for c in range(2)], 1)


def training_parts(seqs: DataFrame, use: DataFrame | None, features: str) -> tuple[DataFrame, int]:
    """(written rows of many pages' hashed features: use, code, n, gold, lengths; in how many parts to read them), from (page_id, blocks).

    ``use`` (page_id, use) has a bit for each model that a page trains; pages without a bit are left out. Only codes are shuffled, two bytes a feature.
    """

    def codes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(0, batch.num_rows, 256):
                part = batch.slice(k, 256)
                pages = part.column("blocks").to_pylist()
                owner, code, lengths = hashed(pages, features)
                n, end = np.bincount(owner, minlength=int(lengths.sum())), np.cumsum(lengths)
                upto = np.r_[0, np.cumsum(n)]
                cells = [(code[upto[e - m] : upto[e]].astype(np.uint16), n[e - m : e].astype(np.int32), np.array([int(b["is_content"]) for b in page], np.int8)) for page, m, e in zip(pages, lengths, end)]
                yield pa.RecordBatch.from_pydict({"page_id": part.column("page_id")} | {c: pa.array([x[i].tobytes() for x in cells], pa.binary()) for i, c in enumerate(("code", "n", "gold"))})

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[dict] = []
        some = 0

        def out() -> pa.RecordBatch:
            lengths = np.array([len(r["gold"]) for r in held], np.int32)
            return pa.RecordBatch.from_pydict({"use": pa.array([held[0]["use"]], pa.int32())} | {c: pa.array([b"".join(r[c] for r in held)], pa.binary()) for c in ("code", "n", "gold")} | {"lengths": pa.array([lengths.tobytes()], pa.binary())})

        for batch in batches:
            for r in batch.to_pylist():
                if held and (r["use"] != held[0]["use"] or some + len(r["code"]) // 2 > PART // 4):
                    yield out()
                    held, some = [], 0
                held.append(r)
                some += len(r["code"]) // 2
        if held:
            yield out()

    each = seqs.select("page_id", "blocks").mapInArrow(codes, "page_id long, code binary, n binary, gold binary")
    each = persist_table(each.withColumn("use", F.lit(1)) if use is None else each.join(use.select("page_id", F.col("use").cast("int").alias("use")), "page_id"), "codes", compression="zstd")
    total = each.agg(F.sum(F.length("code") / 2).alias("n")).first()["n"] or 0  # one row
    parts = max(1, min(PARTS, ceil(total / PART)))
    dealt = each.select("page_id", "use", "code", "n", "gold").repartition(parts, "page_id").sortWithinPartitions("use", "page_id")
    packed = persist_table(dealt.mapInArrow(pack, "use int, code binary, n binary, gold binary, lengths binary"), "training", compression="zstd")
    discard(each)
    return packed, parts


def chain_terms(row: dict, points: dict[int, np.ndarray]) -> Iterator[tuple[int, float, np.ndarray]]:
    """(model, value, gradient) of pages' share in the loss of each model that they train.

    Both labels' weights of a feature are opposite all along, as they start at 0 and their gradients are: a point has the second one's.
    """
    code, n, gold, lengths = (np.frombuffer(row[c], kind).astype(np.int64) for c, kind in (("code", np.uint16), ("n", np.int32), ("gold", np.int8), ("lengths", np.int32)))
    owner, end = np.repeat(np.arange(len(n)), n), np.cumsum(lengths)
    first, last = (end - lengths)[lengths > 0], (end - 1)[lengths > 0]
    inner = np.setdiff1d(np.arange(len(n)), first)
    moves = np.zeros((2, 2))
    np.add.at(moves, (gold[inner - 1], gold[inner]), 1)
    heads, tails = np.bincount(gold[first], minlength=2), np.bincount(gold[last], minlength=2)
    for k, x in points.items():
        if not row["use"] >> k & 1:
            continue
        w, t, s, e = x[:TABLE], x[TABLE : TABLE + 4].reshape(2, 2), x[TABLE + 4 : TABLE + 6], x[TABLE + 6 :]
        z = np.bincount(owner, w[code], len(n))
        got = chain.infer(np.stack([-z, z], 1), lengths, t, s, e)
        gap = got.marginals[:, 1] - gold
        value = got.log_z.sum() - (z * (2 * gold - 1)).sum() - (t * moves).sum() - s @ heads - e @ tails
        ends = [(got.transitions - moves).reshape(-1), got.marginals[first].sum(0) - heads, got.marginals[last].sum(0) - tails]
        yield k, float(value), np.concatenate([np.bincount(code, gap[owner], TABLE), *ends])


def fit_chains(seqs: DataFrame, models: int = 1, use: DataFrame | None = None, features: str = "rich", l2: float = 1.0, steps: int = 60, linked: bool = True) -> list[dict]:
    """Weights of two-label chains, each fitted on all of its annotated pages; ``linked`` False leaves the transitions at 0: independent labels (maximum entropy).

    Models are fitted in step. For each step the tasks sum values and gradients over their pages, and the driver adds up a row for each part and model.
    """
    spark = seqs.sparkSession
    packed, parts = training_parts(seqs, use, features)
    cut = 2 * TABLE

    def loss(asked: dict[int, np.ndarray]) -> dict[int, tuple[float, np.ndarray]]:
        held = spark.sparkContext.broadcast({k: np.r_[x[1:cut:2], x[cut:]] for k, x in asked.items()})

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            sums: dict[int, list] = {}
            for batch in batches:
                for r in range(batch.num_rows):
                    for k, value, grad in chain_terms({c: batch.column(c)[r].as_py() for c in batch.schema.names}, held.value):
                        own = sums.setdefault(k, [0.0, np.zeros(TABLE + 8)])
                        own[0] += value
                        own[1] += grad
            if sums:
                yield pa.RecordBatch.from_pydict({"k": pa.array(list(sums), pa.int32()), "value": [v for v, _ in sums.values()], "grad": pa.array([g.tobytes() for _, g in sums.values()], pa.binary())})

        rows = packed.coalesce(parts).mapInArrow(run, "k int, value double, grad binary").collect()  # a row for each part and model
        held.destroy()
        out = {}
        for k, x in asked.items():
            own = [r for r in rows if r["k"] == k]
            g = np.sum([np.frombuffer(r["grad"], np.float64) for r in own], 0) if own else np.zeros(TABLE + 8)
            grad = np.r_[np.stack([-g[:TABLE], g[:TABLE]], 1).reshape(-1), g[TABLE:] * linked]
            out[k] = sum(r["value"] for r in own) + l2 / 2 * x @ x, grad + l2 * x
        return out

    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", "4m")
    found = minimise_each(loss, [np.zeros(cut + 8) for _ in range(models)], steps)
    discard(packed)
    return [{"features": features, "weights": x[:cut].reshape(TABLE, 2), "transition": x[cut : cut + 4].reshape(2, 2), "start": x[cut + 4 : cut + 6], "end": x[cut + 6 :]} for x in found]


class ChainCrf:
    """Block labels of a page decided together."""

    def __init__(self, features: str = "rich", l2: float = 1.0, steps: int = 60, linked: bool = True):
        self.options = {"features": features, "l2": l2, "steps": steps, "linked": linked}

    def fit(self, seqs: DataFrame) -> "ChainModel":
        return ChainModel(fit_chains(seqs, **self.options)[0])


class ChainModel:
    def __init__(self, model: dict):
        self.model = model

    def transform(self, seqs: DataFrame) -> DataFrame:
        """(page_id, block_no, tokens, n_tokens, p_content, is_content, truth): Viterbi labels and marginals."""
        held = seqs.sparkSession.sparkContext.broadcast(self.model)
        schema = pa.schema([("page_id", pa.int64()), ("block_no", pa.int32()), ("tokens", pa.list_(pa.string())), ("n_tokens", pa.int32()), ("p_content", pa.float64()), ("is_content", pa.bool_()), ("truth", pa.bool_())])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            m = held.value
            for batch in batches:
                for k in range(0, batch.num_rows, 256):
                    part = batch.slice(k, 256)
                    seqs = part.column(1).to_pylist()
                    owner, code, lengths = hashed(seqs, m["features"])
                    z = scores_of(m["weights"], owner, code, int(lengths.sum()))
                    weights = m["transition"], m["start"], m["end"]
                    p, y = chain.infer(z, lengths, *weights).marginals, chain.viterbi(z, lengths, *weights)
                    flat = [b for s in seqs for b in s]
                    ids = np.repeat(part.column(0).to_numpy(), lengths)
                    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array([b["block_no"] for b in flat], pa.int32()), pa.array([b["tokens"] for b in flat], pa.list_(pa.string())), pa.array([b["n_tokens"] for b in flat], pa.int32()), pa.array(p[:, 1], pa.float64()), pa.array(y == 1), pa.array([b["is_content"] for b in flat], pa.bool_())], schema=schema)

        return seqs.select("page_id", "blocks").mapInArrow(run, "page_id long, block_no int, tokens array<string>, n_tokens int, p_content double, is_content boolean, truth boolean")

    marginals = transform


class WordsMaxEnt:
    """Maximum entropy over the words of a block, each block alone; fitted by Spark on all annotated blocks."""

    def __init__(self, reg: float = 0.001, binary: bool = False, iterations: int = 50):
        tf = HashingTF(inputCol="tokens", outputCol="counts", numFeatures=TABLE, binary=binary)
        self.pipeline = Pipeline(stages=[tf, LogisticRegression(featuresCol="counts", labelCol="y", regParam=reg, maxIter=iterations)])

    def fit(self, blocks: DataFrame) -> "WordsModel":
        return WordsModel(self.pipeline.fit(blocks.select("tokens", F.col("is_content").cast("double").alias("y"))))


class WordsModel:
    def __init__(self, model):
        self.model = model

    def transform(self, blocks: DataFrame) -> DataFrame:
        rows = blocks.select("page_id", "block_no", "tokens", "n_tokens", F.col("is_content").alias("truth"))
        p = vector_to_array("probability")[1]
        return self.model.transform(rows).select("page_id", "block_no", "tokens", "n_tokens", p.alias("p_content"), (p > 0.5).alias("is_content"), "truth")


class BlockForest:
    """Random forest over the numeric features of a block and its neighbours' lengths, each block alone; fitted by Spark on all annotated blocks."""

    FEATURES = ("n_tokens", "anchor_share", "nonstop", "entities", "marks", "block_no", "len_before", "len_after")

    def __init__(self, trees: int = 20, depth: int = 8, seed: int = 42):
        vector = VectorAssembler(inputCols=list(self.FEATURES), outputCol="features")
        self.pipeline = Pipeline(stages=[vector, RandomForestClassifier(featuresCol="features", labelCol="y", numTrees=trees, maxDepth=depth, seed=seed)])

    @classmethod
    def rows(cls, blocks: DataFrame) -> DataFrame:
        page = W.partitionBy("page_id").orderBy("block_no")
        near = block_features(blocks).withColumns({"len_before": F.lag("n_tokens", 1, 0).over(page), "len_after": F.lead("n_tokens", 1, 0).over(page)})
        return near.select("page_id", "block_no", "tokens", *[F.coalesce(F.col(c).cast("double"), F.lit(0.0)).alias(c) for c in cls.FEATURES if c not in ("n_tokens", "block_no")], F.col("n_tokens"), F.col("is_content"), F.col("is_content").cast("double").alias("y"))

    def fit(self, blocks: DataFrame) -> "ForestModel":
        return ForestModel(self.pipeline.fit(self.rows(blocks)))


class ForestModel:
    def __init__(self, model):
        self.model = model

    def transform(self, blocks: DataFrame) -> DataFrame:
        p = vector_to_array("probability")[1]
        return self.model.transform(BlockForest.rows(blocks)).select("page_id", "block_no", "tokens", "n_tokens", p.alias("p_content"), (p > 0.5).alias("is_content"), F.col("is_content").alias("truth"))


def content_tokens(labelled: DataFrame, pages: DataFrame) -> DataFrame:
    """(id, tokens) of the blocks labelled as content."""
    from neardup.operators.blocks import page_tokens

    return page_tokens(labelled.filter("is_content"), pages)


def cross_val_predict(kind: str, labelled: DataFrame, folded: DataFrame, training: list[DataFrame]) -> DataFrame:
    """Each page's labels by the model that has not seen its source. ``labelled``: blocks, or pages with their :func:`sequences`; ``training``: the ids for each fold."""
    whole = "blocks" in labelled.columns
    chains = {"rich_crf": {}, "words_crf": {"features": "words"}, "rich_maxent": {"linked": False}}
    of_fold = lambda k: folded.filter(F.col("fold") == k).select(F.col("id").alias("page_id"))

    def predicted(fold: int, ids: DataFrame) -> DataFrame:
        test = labelled.join(of_fold(fold), "page_id", "left_semi")
        train = labelled.join(ids.select(F.col("id").alias("page_id")), "page_id", "left_semi")
        if whole:
            train, test = (x.select("page_id", F.inline("blocks")) for x in (train, test))
        model = (WordsMaxEnt() if kind == "words_maxent" else BlockForest()).fit(train)
        release(labelled.sparkSession)  # of what the steps of a fit leave with the driver
        return model.transform(test)

    if kind in chains:
        seqs = labelled if whole else persist_table(sequences(labelled), "sequences", compression="zstd")
        marks = [ids.select(F.col("id").alias("page_id"), F.lit(1 << k).alias("use")) for k, ids in enumerate(training)]
        use = reduce(DataFrame.unionByName, marks).groupBy("page_id").agg(F.sum("use").alias("use"))
        models = fit_chains(seqs, len(training), use, **chains[kind])
        out = [ChainModel(m).transform(seqs.join(of_fold(k), "page_id", "left_semi")) for k, m in enumerate(models)]
    else:
        out = at_once(*[lambda k=k, ids=ids: predicted(k, ids) for k, ids in enumerate(training)], most=1)
    return reduce(DataFrame.unionByName, out)
