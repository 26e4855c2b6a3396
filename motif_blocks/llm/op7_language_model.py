"""Language-model scoring with deleted interpolation.

The model mixes three estimates of the next token: its share after the same context token, its share of all tokens, and an even share
for all words and one unknown. The weights of the mixture depend on how often the context was seen (buckets of powers
of two) and are learned by expectation-maximisation on counts of a part of the training documents that was held
out of the counts for that purpose; the final counts are those of all training documents. The held-out tokens come together in cells of nearly equal
estimates (an eighth of a power of two), each with its exact number of tokens and its exact mean estimates, so that a pass over the cells is one over the tokens.

Counts are looked up block by block. Documents are dealt to blocks of a bounded size; a block asks for each n-gram it holds
once, with its own counts, in sorted arrays cut by ranges of the key (a part). A part adds up what all blocks have of its n-grams and answers in the
order of the questions, so that answers need no keys. N-grams are 63-bit hashes and one bit for their order; nothing is cut off, and
what is gathered grows with the distinct n-grams of the blocks. A row that is repeated until its copies fill a block goes in once
with its number, and comes out as often.

Defined cases: a null or empty text is its end token; a null doc_id is not held out; repeated rows count and are scored as often as they
occur, whatever their number; without training documents N is 0 and V is 0, and every token has the even share; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialize, parallelism, table
from .op6_quality import is_held_out
from .op8_jaccard_join import _BYTES, _LOWER, _ODD, _SPACE, _mix

FOLDS, HELD_OUT = 7, 2
TUNE_EVERY = 10  # of training documents, one in so many has its counts held out for the weights
BLOCK_BYTES = 2 << 20
PART_BYTES = 16 << 20  # of text for each part
KEY_BYTES = 7
BUCKETS = 16
STEPS = 8  # levels of a power of two
LEVELS = 24 * STEPS
TASK_BLOCKS = 8  # blocks of a task
END = np.uint64(0x5851F42D4C957F2D)  # fixed value: hash of the end token
NONE, KEEP, TUNE = 0, 1, 2  # how a document counts


def tokens(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all tokens of ``texts``, one after the other, and the number of tokens of each."""
    raw = [(t or "").encode() for t in texts]
    data = _LOWER[np.frombuffer(b"\n".join([*raw, b""]), np.uint8)]
    starts = np.concatenate([[0], np.cumsum([len(r) + 1 for r in raw])])
    word = np.concatenate([[False], ~_SPACE[data], [False]])
    edge = np.flatnonzero(word[1:] != word[:-1])
    first, last = edge[::2], edge[1::2]
    # a word's hash is a polynomial of its bytes, from differences of running sums in each stretch of text
    words = np.zeros(len(first), np.uint64)
    step = 1 << 16
    up, down = _tables(step * 2)
    at = 0
    while at < len(first):
        base = first[at]
        to = max(at + 1, int(np.searchsorted(last, base + step)))
        piece = data[base : last[to - 1]]
        if len(piece) > len(up):
            up, down = _tables(len(piece))
        sums = np.zeros(len(piece) + 1, np.uint64)
        np.cumsum(_BYTES[piece] * up[: len(piece)], out=sums[1:])
        a, b = first[at:to] - base, last[at:to] - base
        words[at:to] = _mix((sums[b] - sums[a]) * down[a] + (b - a).astype(np.uint64))
        at = to
    doc = np.searchsorted(starts, first, side="right") - 1
    per = np.bincount(doc, minlength=len(raw))[: len(raw)] if len(raw) else np.zeros(0, np.int64)
    out = np.full(len(words) + len(raw), END)
    out[np.arange(len(words)) + doc] = words
    return out, per + 1


_cached: list[np.ndarray] = []


def _tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _cached or len(_cached[0]) < n:
        room = 1 << (n - 1).bit_length()
        _cached[:] = [np.concatenate([[np.uint64(1)], np.cumprod(np.full(room - 1, b, np.uint64))]) for b in (_ODD, pow(_ODD, -1, 1 << 64))]
    return _cached[0], _cached[1]


def keys_of(tok: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Keys of each token, of its context and of the pair; the lowest bit tells single tokens from pairs."""
    before = np.concatenate([[END], tok[:-1]]) if len(tok) else tok
    one = np.uint64(1)
    return _mix(tok) & ~one, _mix(before) & ~one, _mix(before * np.uint64(_ODD) + tok) | one


def pack_counts(c: np.ndarray) -> bytes:
    """Bytes for small counts; those from 255 on follow with their places."""
    big = np.flatnonzero(c >= 255)
    return np.array([len(c)], "<u4").tobytes() + np.minimum(c, 255).astype(np.uint8).tobytes() + big.astype("<u4").tobytes() + c[big].astype("<u8").tobytes()


def unpack_counts(b: bytes) -> np.ndarray:
    n = int(np.frombuffer(b, "<u4", 1)[0])
    c = np.frombuffer(b, np.uint8, n, 4).astype(np.int64)
    k = (len(b) - 4 - n) // 12
    c[np.frombuffer(b, "<u4", k, 4 + n)] = np.frombuffer(b, "<u8", k, 4 + n + 4 * k).astype(np.int64)
    return c


def _ask(part_bits: int):
    shift = np.uint64(64 - part_bits)

    def run(t: pa.Table) -> pa.Table:
        block, role = t.column("block")[0].as_py(), t.column("role").to_numpy()
        tok, per = tokens(t.column("text").to_pylist())
        single, _, pair = keys_of(tok)
        weight, times = np.repeat(role, per), np.repeat(t.column("times").to_numpy(), per)
        keys, inverse = np.unique(np.concatenate([single, pair]), return_inverse=True)
        keep, tune = (np.bincount(inverse, np.concatenate([times * (weight == r)] * 2), len(keys)).astype(np.int64) for r in (KEEP, TUNE))
        part = (keys >> shift).astype(np.int64)
        ids, cuts = np.unique(part, return_index=True)
        cuts = [*cuts.tolist(), len(keys)]
        low = keys.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :KEY_BYTES]
        rows = [(int(p), block, low[a:b].tobytes(), pack_counts(keep[a:b]), pack_counts(tune[a:b])) for p, a, b in zip(ids, cuts, cuts[1:], strict=False)]
        cols = zip(*rows, strict=True)
        return pa.table([pa.array(c, ty) for c, ty in zip(cols, (pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.binary()), strict=True)], ["part", "block", "keys", "keep", "tune"])

    return run


ANSWER = "part long, block long, keep binary, tune binary, n_keep long, n_tune long, words long"


def _answer(t: pa.Table) -> pa.Table:
    blobs = t.column("keys").to_pylist()
    sizes = [len(b) // KEY_BYTES for b in blobs]
    wide = np.zeros((sum(sizes), 8), np.uint8)
    wide[:, :KEY_BYTES] = np.frombuffer(b"".join(blobs), np.uint8).reshape(-1, KEY_BYTES)
    keys, inverse = np.unique(wide.view("<u8").ravel(), return_inverse=True)
    total = [np.bincount(inverse, np.concatenate([unpack_counts(b) for b in t.column(c).to_pylist()]), len(keys)).astype(np.int64) for c in ("keep", "tune")]
    cuts = np.concatenate([[0], np.cumsum(sizes)])
    answers = [[pack_counts(x[inverse[a:b]]) for a, b in zip(cuts, cuts[1:], strict=False)] for x in total]
    single = (keys & np.uint64(1)) == 0
    stats = [int(total[0][single].sum()), int(total[1][single].sum()), int(((total[0] + total[1])[single] > 0).sum())]
    n = len(sizes)
    part = t.column("part").combine_chunks()
    first = lambda v: pa.array([v] + [0] * (n - 1), pa.int64())
    return pa.table([part, t.column("block").combine_chunks(), pa.array(answers[0], pa.binary()), pa.array(answers[1], pa.binary()), *map(first, stats)], [x.split()[0] for x in ANSWER.split(", ")])


def _seen(docs: pa.Table, answers: pa.Table) -> tuple:
    """Tokens per document and, for each token, the counts of token, context and pair (kept and tuning)."""
    tok, per = tokens(docs.column("text").to_pylist())
    single, context, pair = keys_of(tok)
    keys = np.unique(np.concatenate([single, pair]))
    order = np.argsort(answers.column("part").to_numpy())
    got = []
    for name in ("keep", "tune"):
        blobs = answers.column(name).to_pylist()
        c = np.concatenate([unpack_counts(blobs[i]) for i in order]) if len(order) else np.zeros(0, np.int64)
        if len(c) != len(keys):
            raise ValueError("answers don't fit a block's questions")
        got.append(c)
    # the context END of a first token may be in no answer of a block only if the block is empty
    at = [np.searchsorted(keys, k) for k in (single, context, pair)]
    return per, [[c[i] for i in at] for c in got]


def bucket_of(context_count: np.ndarray) -> np.ndarray:
    return np.minimum(BUCKETS - 1, np.ceil(np.log2(context_count + 1))).astype(np.int64)


def _level(p: np.ndarray) -> np.ndarray:
    """0 for nothing seen, else a step of a part of a power of two."""
    with np.errstate(divide="ignore"):
        return np.where(p > 0, np.clip(LEVELS - 1 + np.round(STEPS * np.log2(p)), 1, LEVELS - 1), 0).astype(np.int64)


def estimates(single, context, pair, n_tokens: int) -> tuple[np.ndarray, np.ndarray]:
    return pair / np.maximum(context, 1), single / max(1, n_tokens)


def learn(bucket: np.ndarray, pair: np.ndarray, single: np.ndarray, counts: np.ndarray, even: float, steps: int = 60) -> np.ndarray:
    """Weights (pair, single, even) of each context bucket by expectation-maximisation over held-out counts and their estimates."""
    p = np.stack([pair, single, np.full(len(bucket), even)])
    w = np.full((BUCKETS, 3), 1 / 3)
    w[0] = [0, 0.9, 0.1]  # a context never seen has no pairs
    for _ in range(steps):
        joint = w[bucket].T * p
        share = joint / np.maximum(joint.sum(axis=0), 1e-300) * counts
        new = np.stack([np.bincount(bucket, s, BUCKETS) for s in share], axis=1) + [0.01, 0.01, 0.01]
        new[0, 0] = 0
        w = new / new.sum(axis=1, keepdims=True)
    return w


def scored(docs: DataFrame, folds: int = FOLDS, held_out: int = HELD_OUT) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, perplexity for each row of ``docs``."""
    out_of = is_held_out(F.col("doc_id"), folds, held_out)
    tune = F.pmod(F.floor(F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) / folds), F.lit(TUNE_EVERY)) == 0
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    size = rows.agg(F.sum(F.octet_length("text").cast("long")), F.count(F.lit(1))).first()
    weight = (size[0] or 0) + 64 * size[1]
    blocks = max(1, -(-weight // BLOCK_BYTES))
    tuned = max(1, -(-blocks // TUNE_EVERY))
    part_bits = min(20, max(1, (weight // PART_BYTES).bit_length()))
    role = F.when(out_of, NONE).when(tune, TUNE).otherwise(KEEP)
    spot = F.xxhash64("doc_id", "text")
    rows = rows.withColumns({"role": role.cast("long"), "times": F.lit(1).cast("long")})
    # rows that are repeated until they fill a block go in once
    hot, _ = materialize(rows.groupBy(spot.alias("spot")).agg((F.sum(F.octet_length("text") + 64)).alias("size"), F.count(F.lit(1)).alias("n")).filter((F.col("n") > 1) & (F.col("size") > BLOCK_BYTES)).select("spot"), "op7-hot")
    if repeated := bool(hot.head(1)):
        marked = rows.withColumn("spot", spot)
        once = marked.join(hot, "spot", "left_semi").groupBy("doc_id", "spot", "role").agg(F.first("text").alias("text"), F.sum("times").alias("times"))
        rows = marked.join(hot, "spot", "left_anti").drop("spot").unionByName(once.drop("spot"))
    tasks = max(parallelism(docs.sparkSession), -(-blocks // TASK_BLOCKS))
    dealt = rows.withColumn("block", F.when(F.col("role") == TUNE, blocks + F.pmod(spot, F.lit(tuned))).otherwise(F.pmod(spot, F.lit(blocks))).cast("long"))

    asked = dealt.repartition(tasks, "block").groupBy("block").applyInArrow(_ask(part_bits), "part long, block long, keys binary, keep binary, tune binary")
    answers, _ = materialize(asked.repartition(max(parallelism(docs.sparkSession), 1 << part_bits), "part").groupBy("part").applyInArrow(_answer, ANSWER), "op7-answers")
    n_keep, n_tune, words = (int(x or 0) for x in answers.agg(F.sum("n_keep"), F.sum("n_tune"), F.sum("words")).first())
    n_all, even = n_keep + n_tune, 1 / (words + 1)

    def cells(texts: pa.Table, got: pa.Table) -> pa.Table:
        if not texts.num_rows:
            return pa.table([pa.array([], t) for t in (*[pa.int64()] * 2, *[pa.float64()] * 2)], ["cell", "n", "pairs", "singles"])
        per, (keep, _) = _seen(texts, got)
        times = np.repeat(texts.column("times").to_numpy(), per)
        pair, single = estimates(*keep, n_keep)
        cell, inverse = np.unique(bucket_of(keep[1]) * LEVELS**2 + _level(pair) * LEVELS + _level(single), return_inverse=True)
        n, pairs, singles = (np.bincount(inverse, times * x) for x in (np.ones(len(pair)), pair, single))
        return pa.table([pa.array(cell), pa.array(n.astype(np.int64)), pa.array(pairs), pa.array(singles)], ["cell", "n", "pairs", "singles"])

    own = answers.select("part", "block", "keep", "tune")
    fewer = max(1, -(-tasks // TUNE_EVERY))
    held = dealt.filter(F.col("role") == TUNE).repartition(fewer, "block").groupBy("block").cogroup(own.filter(F.col("block") >= blocks).repartition(fewer, "block").groupBy("block")).applyInArrow(cells, "cell long, n long, pairs double, singles double")
    # at most BUCKETS * LEVELS^2 rows come to the driver, however large the corpus is
    found = held.groupBy("cell").agg(F.sum("n").alias("n"), F.sum("pairs").alias("pairs"), F.sum("singles").alias("singles")).orderBy("cell").toPandas()
    n = found["n"].to_numpy(float)
    mix = learn(found["cell"].to_numpy(np.int64) // LEVELS**2, found["pairs"].to_numpy(float) / n, found["singles"].to_numpy(float) / n, n, even)

    def score(texts: pa.Table, got: pa.Table) -> pa.Table:
        names = ["doc_id", "role", "times", "n_tokens", "n_known", "base_score", "score"]
        if not texts.num_rows:
            return pa.table([pa.array([], t) for t in (*[pa.int64()] * 5, *[pa.float64()] * 2)], names)
        per, (keep, tune) = _seen(texts, got)
        single, context, pair = (a + b for a, b in zip(keep, tune, strict=True))
        share = np.stack([*estimates(single, context, pair, n_all), np.full(len(single), even)])
        logs = np.log10((mix[bucket_of(context)].T * share).sum(axis=0))
        base = np.log10((single + 1) / (n_all + words + 1))
        cut = np.concatenate([[0], np.cumsum(per)[:-1]])
        sums = [np.add.reduceat(x, cut) for x in ((single > 0).astype(np.int64), base, logs)]
        return pa.table([*(texts.column(c).combine_chunks() for c in names[:3]), pa.array(per), *map(pa.array, sums)], names)

    final = dealt.repartition(tasks, "block").groupBy("block").cogroup(own.repartition(tasks, "block").groupBy("block")).applyInArrow(score, "doc_id long, role long, times long, n_tokens long, n_known long, base_score double, score double")
    if repeated:
        final = final.withColumn("times", F.explode(F.sequence(F.lit(1).cast("long"), "times")))
    return final.select("doc_id", (F.col("role") == NONE).alias("held_out"), "n_tokens", "n_known", F.lit(n_all).cast("long").alias("train_tokens"), "base_score", "score", F.pow(F.lit(10.0), -F.col("score") / F.col("n_tokens")).alias("perplexity"))


def op7_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scored(table(spark, sf_dir, "documents"))


QUERIES = {"op7_language_model": op7_language_model}
ORACLES: dict[str, str] = {}
