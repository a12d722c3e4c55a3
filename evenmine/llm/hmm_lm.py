"""LM scoring with a hidden Markov language model.

Training text: documents whose crc32(doc_id as text) mod 10 is not 0. Word counts are
gathered over all of them. The model emits ``WORDS`` frequent words singly, the end of
a text, and every other word through one of ``CLASSES`` classes of its last letters;
within a class a word has its smoothed share, so unseen words have a probability too.

Baum-Welch: every pass takes scaled forward-backward counts of all training texts,
many sequences abreast in numpy, summed per task and then over tasks; only the summed
counts (bounded by states times symbols) reach the driver, which re-estimates. Passes
follow until the likelihood of all training text rises by no more than ``TOLERANCE`` of
itself. Where they start is found on a bounded sample of text blocks. For training a
text is cut in blocks of ``BLOCK`` symbols. Scoring runs the scaled forward recursion over whole texts.

Words beyond the ``LEXICON`` most frequent are met with their counts in a shuffle join,
so nothing that is sent to all tasks grows with the corpus.

Defined cases
* null or empty text: the end token alone; null ``doc_id``: held out;
* rows that repeat a ``doc_id`` and text: each counts in training, one row is returned;
* no training text: every word is unknown and the model falls back to uniform emissions;
* an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from .common import slices, staged, text_of

STATES, WARM_PASSES = 8, 12
#: Passes over all training text end when one raises its log-likelihood by no more than this share.
TOLERANCE = 1e-3
WORDS, CLASSES, LEXICON = 16_384, 256, 131_072
#: Symbols in a training block; blocks in the warm-up sample; longest word, in bytes, that is sent to tasks.
BLOCK, WARM_BLOCKS, LONGEST = 512, 1500, 64
FLUSH = 300_000
#: Sequences that go abreast at most, in scoring and in training (which keeps what it passed on the way).
ABREAST, TRAIN_ABREAST = 4096, 1024
#: Pseudo-counts: of base counts (fixed by the contract), of emissions.
ADD, EMIT = 0.1, 1.0


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(10)) == 0, F.lit(True))


def word_class(word: str) -> int:
    """The class of a word's last two characters."""
    return xxh64_intdigest(word[-2:].encode(), 42) % CLASSES


def _class_column(word: Column) -> Column:
    return F.pmod(F.xxhash64(F.right(word, F.lit(2))), F.lit(CLASSES)).cast("int")


def vocabulary(docs: DataFrame) -> DataFrame:
    """(token, c) over training texts; the empty token stands for the end of a text. Stored."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter[bytes] = Counter()
        ends = 0

        def out() -> pa.RecordBatch:
            b = pa.RecordBatch.from_arrays([pa.array([k.decode() for k in seen], pa.string()), pa.array(seen.values(), pa.int64())], names=["token", "n"])
            seen.clear()
            return b

        for batch in slices(batches):
            for t in batch.column(0).cast(pa.binary()):
                seen.update(t.as_py().lower().split())
                ends += 1
                if len(seen) > FLUSH:
                    yield out()
        if ends:
            seen[b""] += ends
        yield out()

    train = docs.where(~held_out(F.col("doc_id"))).select(text_of(docs).alias("text"))
    return staged(train.mapInArrow(run, "token string, n bigint").groupBy("token").agg(F.sum("n").alias("c")), "vocabulary")


@dataclass
class Lexicon:
    """What every task knows: frequent words with their symbols and counts, sizes, class totals."""

    symbol: dict[bytes, int]
    count: dict[bytes, int]
    total: int
    types: int
    class_total: np.ndarray
    class_types: np.ndarray

    @property
    def symbols(self) -> int:
        return WORDS + CLASSES + 1

    def base(self, c: int) -> float:
        return math.log10((c + ADD) / (self.total + ADD * (self.types + 1)))

    def within(self, k: int, c: int) -> float:
        """log10 share of a word of count ``c`` within class ``k``."""
        return math.log10((c + ADD) / (self.class_total[k] + ADD * (self.class_types[k] + 1)))


END = WORDS + CLASSES


def lexicon(vocab: DataFrame) -> Lexicon:
    size = vocab.agg(F.sum("c").alias("n"), F.count("*").alias("v")).first()
    short = vocab.where((F.col("token") != "") & (F.octet_length("token") <= LONGEST))
    # The least count whose words fit is read off a histogram of a few hundred rows; a sort would send every task's best to the driver.
    level = F.floor(F.log2("c") * 16).cast("int")
    fits, words_so_far = None, 0
    for r in sorted(short.groupBy(level.alias("l")).agg(F.count("*").alias("n"), F.min("c").alias("c")).collect(), key=lambda r: -r["l"]):
        words_so_far += r["n"]
        if words_so_far > LEXICON:
            break
        fits = r["c"]
    top = short.where(F.col("c") >= fits).collect() if fits is not None else []
    top.sort(key=lambda r: (-r["c"], r["token"]))
    words = {r["token"].encode(): i for i, r in enumerate(top[:WORDS])}
    counts = {r["token"].encode(): r["c"] for r in top}
    ends = vocab.where("token = ''").first()
    counts[b""] = ends["c"] if ends else 0
    total, types = np.zeros(CLASSES), np.zeros(CLASSES)
    grouped = vocab.where("token != ''").groupBy(_class_column(F.col("token")).alias("k")).agg(F.sum("c").alias("n"), F.count("*").alias("v")).collect()
    for r in grouped:
        total[r["k"]], types[r["k"]] = r["n"], r["v"]
    for r in top[:WORDS]:
        k = word_class(r["token"])
        total[k] -= r["c"]
        types[k] -= 1
    return Lexicon(words, counts, size["n"] or 0, size["v"] or 0, total, types)


ENCODED = "th bigint, held_out boolean, n_tokens bigint, n_lex bigint, base_lex double, within_lex double, ids array<int>, rare array<struct<token:string,tf:int>>"


def encode(docs: DataFrame, lex: Lexicon) -> DataFrame:
    """Texts as symbols, with what the lexicon alone can score, and the words beyond it. Stored."""
    shared = docs.sparkSession.sparkContext.broadcast(lex)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        tail: dict[bytes, tuple[int, float, float]] = {}
        for w, c in own.count.items():
            if w in own.symbol:
                tail[w] = (own.symbol[w], own.base(c), 0.0)
            elif w:
                k = word_class(w.decode())
                tail[w] = (WORDS + k, own.base(c), own.within(k, c))
        end = own.base(own.count[b""])
        for b in slices(batches):
            out: list[tuple] = []
            flat: list[np.ndarray] = []
            words_out: list[str] = []
            counts_out: list[int] = []
            ends = [0]
            for t in b.column(3).cast(pa.binary()):
                tf = Counter(words := t.as_py().lower().split())
                base, within, known = end, 0.0, int(own.count[b""] > 0)
                here: dict[bytes, int] = {}
                for w, n in tf.items():
                    hit = tail.get(w)
                    if hit is None:
                        word = w.decode()
                        here[w] = WORDS + word_class(word)
                        words_out.append(word)
                        counts_out.append(n)
                    else:
                        here[w] = hit[0]
                        base += n * hit[1]
                        within += n * hit[2]
                        known += n
                ids = np.empty(len(words) + 1, np.int32)
                ids[:-1] = list(map(here.__getitem__, words))
                ids[-1] = END
                flat.append(ids)
                out.append((len(ids), known, base, within))
                ends.append(len(words_out))
            n, known, base, within = zip(*out, strict=True)
            rare = pa.StructArray.from_arrays([pa.array(words_out, pa.string()), pa.array(counts_out, pa.int32())], names=["token", "tf"])
            offsets = pa.array(np.concatenate([[0], np.cumsum([len(x) for x in flat])]).astype(np.int32))
            arrays = [b.column(0), b.column(1), b.column(2), pa.array(n, pa.int64()), pa.array(known, pa.int64()), pa.array(base, pa.float64()), pa.array(within, pa.float64())]
            arrays += [pa.ListArray.from_arrays(offsets, pa.array(np.concatenate(flat))), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), rare)]
            yield pa.RecordBatch.from_arrays(arrays, names=["doc_id", "th", "held_out", "n_tokens", "n_lex", "base_lex", "within_lex", "ids", "rare"])

    text = text_of(docs)
    rows = docs.select("doc_id", F.xxhash64(text).alias("th"), held_out(F.col("doc_id")).alias("h"), text.alias("text"))
    return staged(rows.mapInArrow(run, f"doc_id {kind}, {ENCODED}"), "encoded")


@dataclass
class Model:
    first: np.ndarray  # (K,) at the start of a text
    later: np.ndarray  # (K,) at the start of a later block, in training alone
    move: np.ndarray  # (K, K)
    emit: np.ndarray  # (symbols, K): P(symbol | state)


def _batches(seqs: list[np.ndarray], abreast: int = ABREAST) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(order of the sequences by falling length, padded symbols by step) of up to ``abreast`` sequences."""
    order = sorted(range(len(seqs)), key=lambda i: -len(seqs[i]))
    for at in range(0, len(order), abreast):
        part = order[at : at + abreast]
        yield np.array(part), np.array([len(seqs[i]) for i in part])


def _by_step(seqs: list[np.ndarray], part: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All symbols of sequences of falling length, step by step, and where each step begins."""
    top = int(lengths[0])
    flat = np.concatenate([seqs[i] for i in part])
    active = np.searchsorted(-lengths, -np.arange(1, top + 1), side="right")
    edge = np.concatenate([[0], np.cumsum(active)])
    row = np.repeat(np.arange(len(part)), lengths)
    step = np.arange(len(flat)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
    out = np.empty_like(flat)
    out[edge[step] + row] = flat
    return out, edge


def forward(model: Model, seqs: list[np.ndarray]) -> np.ndarray:
    """Natural-log likelihood of each whole sequence, by the scaled forward recursion."""
    out = np.zeros(len(seqs))
    for part, lengths in _batches(seqs):
        symbols, edge = _by_step(seqs, part, lengths)
        a = np.broadcast_to(model.first, (len(part), len(model.first)))
        total = np.zeros(len(part))
        for t in range(len(edge) - 1):
            e = model.emit[symbols[edge[t] : edge[t + 1]]]
            n = len(e)
            a = (a[:n] @ model.move if t else a) * e
            s = a.sum(axis=1)
            total[:n] += np.log(s)
            a /= s[:, None]
        out[part] = total
    return out


def expected(model: Model, seqs: list[np.ndarray], begins: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
    """Baum-Welch counts of training blocks: (starts of texts, moves, emissions, log-likelihood). ``begins``: which blocks begin a text."""
    k = len(model.first)
    starts, moves, emits, ll = np.zeros(k), np.zeros((k, k)), np.zeros_like(model.emit), 0.0
    ones = np.ones(k)
    for part, lengths in _batches(seqs, TRAIN_ABREAST):
        symbols, edge = _by_step(seqs, part, lengths)
        # Step by step: emissions, scaled forward values (later the states' shares) and scales of all sequences.
        e = model.emit[symbols]
        alpha, scale = np.empty_like(e), np.empty(len(symbols))
        a = np.where(begins[part][:, None], model.first, model.later) * e[: edge[1]]
        for t in range(len(edge) - 1):
            at = slice(edge[t], edge[t + 1])
            if t:
                a = (a[: edge[t + 1] - edge[t]] @ model.move) * e[at]
            s = a @ ones
            a /= s[:, None]
            alpha[at], scale[at] = a, s
        ll += float(np.log(scale).sum())
        e /= scale[:, None]
        back = model.move.T.copy()
        b = np.ones((edge[-1] - edge[-2], k))
        for t in range(len(edge) - 2, -1, -1):
            at = slice(edge[t], edge[t + 1])
            if t < len(edge) - 2:
                eb = e[edge[t + 1] : edge[t + 2]] * b
                m = len(eb)
                moves += alpha[at][:m].T @ eb
                b = np.ones((edge[t + 1] - edge[t], k))
                np.matmul(eb, back, out=b[:m])
            alpha[at] *= b
        starts += alpha[: edge[1]][begins[part]].sum(axis=0)
        for j in range(k):
            emits[:, j] += np.bincount(symbols, alpha[:, j], len(emits))
    return starts, moves * model.move, emits, ll


def reestimate(starts: np.ndarray, moves: np.ndarray, emits: np.ndarray) -> Model:
    unigram = emits.sum(axis=1) + ADD
    unigram /= unigram.sum()
    emit = emits + EMIT * unigram[:, None] * 16
    first = starts + 1.0
    move = moves + 1.0
    share = emits.sum(axis=0) + 1.0
    return Model(first / first.sum(), share / share.sum(), move / move.sum(axis=1, keepdims=True), emit / emit.sum(axis=0, keepdims=True))


def warm_start(sample: list[np.ndarray], begins: np.ndarray, symbols: int, states: int = STATES, passes: int = WARM_PASSES) -> Model:
    """A model from a bounded sample: blocks are grouped by the symbols they share, states start from the groups."""
    rng = np.random.default_rng(7)
    counts = np.zeros(symbols) + 1e-9
    for s in sample:
        counts += np.bincount(s, minlength=symbols)
    common = np.argsort(-counts)[:2000]
    place = np.full(symbols, -1)
    place[common] = np.arange(len(common))
    bags = np.zeros((len(sample), len(common)))
    for i, s in enumerate(sample):
        p = place[s]
        bags[i] = np.bincount(p[p >= 0], minlength=len(common))
    group = rng.integers(0, states, len(sample))
    log_all = None
    for _ in range(15):  # mixture of unigrams, hard assignment
        per = np.stack([bags[group == g].sum(axis=0) for g in range(states)]) + 0.5 * counts[common] / counts[common].sum() * 50
        log_all = np.log(per / per.sum(axis=1, keepdims=True))
        group = np.argmax(bags @ log_all.T + 1e-3 * rng.standard_normal((len(sample), states)), axis=1)
    emits = np.zeros((symbols, states))
    for i, s in enumerate(sample):
        emits[:, group[i]] += np.bincount(s, minlength=symbols)
    emits = 0.9 * emits + 0.1 * counts[:, None] / states * np.exp(0.3 * rng.standard_normal((symbols, states)))
    share = np.bincount(group, minlength=states) + 1.0
    model = reestimate(share, np.eye(states) * 50 + 1, emits)
    for _ in range(passes):
        model = reestimate(*expected(model, sample, begins)[:3])
    return model


def _blocks(lists: Iterable) -> tuple[list[np.ndarray], np.ndarray]:
    seqs, begins = [], []
    for ids in lists:
        for at in range(0, len(ids), BLOCK):
            seqs.append(ids[at : at + BLOCK])
            begins.append(at == 0)
    return seqs, np.array(begins, bool)


def _arrays(column: pa.Array) -> list[np.ndarray]:
    values, offsets = column.flatten().to_numpy(zero_copy_only=False), np.concatenate([[0], np.cumsum(column.value_lengths().to_numpy(zero_copy_only=False))])
    return [values[a:b] for a, b in zip(offsets, offsets[1:], strict=False)]


def baum_welch(train: DataFrame, model: Model) -> tuple[Model, float]:
    """One pass over all training texts, counts per task, summed by symbol over tasks: the next model, and the log-likelihood under ``model``."""
    shared = train.sparkSession.sparkContext.broadcast(model)
    k = len(model.first)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        starts, moves, emits, like = np.zeros(k), np.zeros((k, k)), np.zeros_like(own.emit), np.zeros((1, k))
        for b in batches:
            seqs, begins = _blocks(_arrays(b.column(0)))
            if seqs:
                s, m, e, ll = expected(own, seqs, begins)
                starts, moves, emits = starts + s, moves + m, emits + e
                like[0, 0] += ll
        rows = np.concatenate([starts[None, :], moves, emits, like])
        keep = np.flatnonzero(rows.any(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(keep.astype(np.int32)), *(pa.array(rows[keep, j].copy()) for j in range(k))], names=["row", *(f"s{j}" for j in range(k))])

    parts = train.select("ids").mapInArrow(run, "row int, " + ", ".join(f"s{j} double" for j in range(k)))
    summed = parts.groupBy("row").agg(*[F.sum(f"s{j}").alias(f"s{j}") for j in range(k)]).toPandas().sort_values("row")
    full = np.zeros((2 + k + len(model.emit), k))
    full[summed["row"].to_numpy()] = summed[[f"s{j}" for j in range(k)]].to_numpy()
    return reestimate(full[0], full[1 : 1 + k], full[1 + k : -1]), float(full[-1, 0])


def train_model(encoded: DataFrame, symbols: int, tolerance: float = TOLERANCE, history: list[float] | None = None) -> Model:
    """A model trained on all texts that are not held out until their likelihood stops rising; ``history`` takes it pass by pass."""
    train = encoded.where(~F.col("held_out"))
    cut = F.transform(F.sequence(F.lit(0), (F.size("ids") - 1).cast("int"), F.lit(BLOCK)), lambda at: F.struct(F.slice("ids", at + 1, F.lit(BLOCK)).alias("ids"), (at == 0).alias("b"), at.alias("at")))
    blocks = train.select("doc_id", "th", F.explode(cut).alias("x"))
    # A hash threshold draws about twice the blocks wanted before the sort, so tasks send no more than that in all.
    total = train.agg(F.sum(F.ceil(F.size("ids") / BLOCK)).alias("n")).first()["n"] or 0
    share = min(1.0, 2 * WARM_BLOCKS / max(1, total))
    h = F.xxhash64("doc_id", "th", "x.at")
    drawn = blocks.where(F.pmod(h, F.lit(1 << 40)) < int(share * (1 << 40))).orderBy(h, "doc_id").select("x.ids", "x.b").limit(WARM_BLOCKS).toPandas()
    if not len(drawn):
        return Model(np.full(STATES, 1 / STATES), np.full(STATES, 1 / STATES), np.full((STATES, STATES), 1 / STATES), np.full((symbols, STATES), 1 / symbols))
    model = warm_start([np.asarray(x, np.int32) for x in drawn["ids"]], drawn["b"].to_numpy(bool), symbols)
    last = -math.inf
    while True:
        model, now = baum_welch(train, model)
        if history is not None:
            history.append(now)
        if now - last <= tolerance * abs(now):
            return model
        last = now


def score(docs: DataFrame) -> DataFrame:
    """Per distinct (doc_id, text): doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score."""
    vocab = vocabulary(docs)
    lex = lexicon(vocab)
    encoded = encode(docs, lex)
    model = docs.sparkSession.sparkContext.broadcast(train_model(encoded, lex.symbols))
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ll = forward(model.value, _arrays(b.column(2))) / math.log(10)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(ll)], names=["doc_id", "th", "hmm"])

    likelihood = encoded.select("doc_id", "th", "ids").mapInArrow(run, f"doc_id {kind}, th bigint, hmm double").select(F.col("doc_id").alias("_hd"), F.col("th").alias("_ht"), "hmm").dropDuplicates(["_hd", "_ht"])
    rare = encoded.dropDuplicates(["doc_id", "th"]).select("doc_id", "th", F.explode("rare").alias("x")).select("doc_id", "th", "x.token", "x.tf")
    c = F.coalesce("c", F.lit(0))
    k = _class_column(F.col("token")) + 1
    log10 = lambda top, below: F.log10(top / below)
    size = lit_array(lex.class_total + ADD * (lex.class_types + 1))
    extra = (
        rare.join(vocab, "token", "left")
        .groupBy("doc_id", "th")
        .agg(
            F.sum(F.when(c > 0, F.col("tf")).otherwise(0)).alias("n_rare"),
            F.sum(F.col("tf") * log10(c + ADD, F.lit(lex.total + ADD * (lex.types + 1)))).alias("base_rare"),
            F.sum(F.col("tf") * log10(c + ADD, F.element_at(size, k))).alias("within_rare"),
        )
        .select(F.col("doc_id").alias("_rd"), F.col("th").alias("_rt"), "n_rare", "base_rare", "within_rare")
    )
    e = encoded.drop("ids", "rare").dropDuplicates(["doc_id", "th"])
    out = e.join(extra, e["doc_id"].eqNullSafe(extra["_rd"]) & (e["th"] == extra["_rt"]), "left")
    out = out.join(likelihood, out["doc_id"].eqNullSafe(likelihood["_hd"]) & (out["th"] == likelihood["_ht"]))
    zero = lambda x: F.coalesce(x, F.lit(0))
    return out.select(
        "doc_id",
        "held_out",
        "n_tokens",
        (F.col("n_lex") + zero("n_rare")).cast("long").alias("n_known"),
        F.lit(lex.total).cast("long").alias("train_tokens"),
        (F.col("base_lex") + zero("base_rare")).alias("base_score"),
        (F.col("hmm") + F.col("within_lex") + zero("within_rare")).alias("score"),
    )


def lit_array(values: np.ndarray) -> Column:
    return F.array(*[F.lit(float(v)) for v in values])


def query(spark, sf_dir: str) -> DataFrame:
    return score(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
