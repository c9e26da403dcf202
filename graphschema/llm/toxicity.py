"""Toxicity by weak supervision: lexicon and pattern voters, a generative label model, and a linear classifier on its posteriors.

Lexicons hold words and word beginnings that labelled rows tie to toxic text. Voters answer for every document of the corpus; the
histogram of their answers (at most 2**voters rows) fits a latent-class model: each class has a rate for every voter, and a forest
of dependent voters (the strongest pairwise information left within a class) corrects for voters that err together. The model's posterior
labels, of the voters' answers alone, of a bounded sample train a logistic regression on lexicon entries, which scores the corpus.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise
from .tokens import release
from .words import slices, words_of

LEXICONS = 10
BEGINNINGS = (4, 5, 6, 7, 8)
MANY = 3
# Common words of abuse, to start from where few rows are labelled.
SEEDS = (
    "abruti asqueroso basura blöd clown crétin disgusting dreck dumb dumm débile dégoûtant ekelhaft escoria estúpido idiot idiota imbécil imbécile "
    "inútil loser minable moron ordure patético pathetic payaso perdedor scum stupid stupide tonto trash trottel versager wertlos worthless"
).split()
SEED_WEIGHT = 2.0
PATTERNS = ("shouting", "marks", "symbols", "short", "digits", "links")


def features_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(document, hash) of every word, word beginning, and beginning of MANY or more different words, each once a document."""
    words = words_of(pc.utf8_lower(column), letters=True)
    own = words.hashes()
    order, first = _distinct(words.doc, own)
    kept = order[first]  # one place of each word in a document
    doc, own = words.doc[kept], own[kept]
    size = (words.ends - words.starts)[kept]
    docs, hashes = [doc], [own]
    for n in BEGINNINGS:
        some = np.flatnonzero(size > n)
        d, h = doc[some], words.hashes(n)[kept][some] ^ np.uint64(n)
        order, first = _distinct(d, h)
        at = np.flatnonzero(first)
        often = np.diff(np.append(at, len(order)))
        d, h = d[order[at]], h[order[at]]
        docs += [d, d[often >= MANY]]
        hashes += [h, ~h[often >= MANY]]
    return np.concatenate(docs), np.concatenate(hashes)


def _distinct(doc: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """An order that sorts by (document, hash), and which places in it begin a new pair."""
    order = np.lexsort((h, doc))
    d, k = doc[order], h[order]
    first = np.ones(len(d), bool)
    first[1:] = (d[1:] != d[:-1]) | (k[1:] != k[:-1])
    return order, first


def pattern_votes(column: pa.Array) -> np.ndarray:
    """Answers of the pattern voters, one row a document: shares of kinds of bytes and whole-text properties."""
    wide = pa.types.is_large_string(column.type)
    offsets = np.frombuffer(column.buffers()[1], np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = column.buffers()[2]
    data = np.frombuffer(raw, np.uint8)[offsets[0] : offsets[-1]] if raw is not None and len(column) else np.zeros(0, np.uint8)
    offsets = offsets - offsets[0]
    size = np.maximum(1, np.diff(offsets))

    def share(which: np.ndarray) -> np.ndarray:
        sums = np.concatenate([[0], np.cumsum(which)])
        return (sums[offsets[1:]] - sums[offsets[:-1]]) / size

    upper, lower = (data >= 65) & (data <= 90), (data >= 97) & (data <= 122)
    links = pc.fill_null(pc.match_substring_regex(column, r"https?://|www\."), False).to_numpy(zero_copy_only=False)
    return np.stack([share(upper) > 0.5 * (share(lower) + 1e-9), share(data == 33) > 0.01, share(np.isin(data, np.frombuffer(b"#$%&*@", np.uint8))) > 0.05, np.diff(offsets) < 200, share((data >= 48) & (data <= 57)) > 0.05, links], 1).astype(np.uint8)


@dataclass
class Lexicon:
    """Sorted hashes of entries, the voter of each, and their weights in the classifier."""

    entries: np.ndarray
    voter: np.ndarray
    prior: np.ndarray = field(default_factory=lambda: np.zeros(0))
    weights: np.ndarray = field(default_factory=lambda: np.zeros(0))
    bias: float = 0.0

    def hits(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(document, entry) of every entry that occurs, each once a document, by document."""
        if not len(self.entries):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        doc, h = features_of(column)
        at = np.minimum(np.searchsorted(self.entries, h), len(self.entries) - 1)
        hit = np.flatnonzero(self.entries[at] == h)
        hit = hit[np.argsort(doc[hit], kind="stable")]
        return doc[hit], at[hit]

    def votes(self, column: pa.Array) -> np.ndarray:
        """Answers of all voters, one row a document."""
        doc, entry = self.hits(column)
        out = np.zeros((len(column), LEXICONS), np.uint8)
        out[doc, self.voter[entry]] = 1
        return np.concatenate([out, pattern_votes(column)], 1)


def pack_votes(votes: np.ndarray) -> np.ndarray:
    return votes.astype(np.int64) @ (1 << np.arange(votes.shape[1], dtype=np.int64))


def sample_training(spark: SparkSession, docs: DataFrame, labels: DataFrame, max_rows: int, seed: int = 11) -> DataFrame:
    """At most max_rows labelled rows whose crc32(doc_id) mod 4 is not 2, up to a third of them toxic: doc_id, text, toxic."""
    usable = labels.where("toxic is not null and doc_id is not null").where(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(4)) != 2)
    usable = usable.groupBy(F.col("doc_id").alias("l_id")).agg(F.max((F.col("toxic") == 1).cast("int")).alias("l_toxic"))
    order = [F.xxhash64(F.lit(seed), "l_id"), F.col("l_id")]
    some = usable.where("l_toxic = 1").orderBy(*order).limit(max_rows // 3).unionByName(usable.where("l_toxic = 0").orderBy(*order).limit(max_rows - max_rows // 3))
    some = F.broadcast(materialise(spark, some, "labels"))  # max_rows at most
    texts = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return texts.join(some, F.col("doc_id") == F.col("l_id")).select("doc_id", "text", F.col("l_toxic").alias("toxic"))


def learn_lexicon(train: DataFrame, max_entries: int = 600, least: int = 3, share: float = 0.02) -> Lexicon:
    """Entries in a share of the toxic texts, and in `least` of them (equal texts count once), that are over eight times likelier there than in others.

    Lexicons hold entries of like purity, so that the label model has voters of unlike accuracy to tell apart; the last one holds the common words of abuse.
    """
    one = train.dropDuplicates(["text", "toxic"]).select("text", "toxic")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release()
        for batch in batches:
            toxic = batch.column(1).to_numpy(zero_copy_only=False).astype(np.int64)
            for a, b in slices(batch.column(0)):
                doc, h = features_of(batch.column(0)[a:b])
                key, at = np.unique(h, return_inverse=True)
                bad = np.bincount(at, toxic[a:b][doc], len(key)).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(bad), pa.array(np.bincount(at, minlength=len(key)).astype(np.int64) - bad)], ["h", "bad", "good"])

    bad_n, good_n = one.agg(F.count(F.when(F.col("toxic") == 1, 1)), F.count(F.when(F.col("toxic") == 0, 1))).first()
    counts = one.mapInArrow(count, "h bigint, bad bigint, good bigint").groupBy("h").agg(F.sum("bad").alias("bad"), F.sum("good").alias("good"))
    rate = (F.col("bad") / max(bad_n, 1)) / ((F.col("good") + 0.5) / max(good_n, 1))
    support = max(least, math.ceil(share * bad_n))
    rows = counts.where((F.col("bad") >= support) & (rate > 8)).orderBy(F.desc("bad"), F.asc("good"), "h").limit(max_entries).collect()
    rows.sort(key=lambda r: (-r.bad / (r.good + 1), -r.bad, r.h))
    seeds = words_of(pa.array(SEEDS), letters=True).hashes()
    learned = np.array([r.h for r in rows], np.int64).view(np.uint64)
    learned = learned[~np.isin(learned, seeds)]
    entries = np.concatenate([seeds, learned])
    voter = np.concatenate([np.full(len(seeds), LEXICONS - 1), np.arange(len(learned)) * (LEXICONS - 1) // max(1, len(learned))])
    prior = np.where(np.arange(len(entries)) < len(seeds), SEED_WEIGHT, 0.0)
    order = np.argsort(entries)
    return Lexicon(entries[order], voter[order], prior[order])


@dataclass
class LabelModel:
    """A latent binary class with voters' rates in each class, and a forest of dependent voters."""

    prior: float
    rates: np.ndarray  # [class, voter]: how often the voter answers 1
    edges: list[tuple[int, int, np.ndarray]]  # voters i, j and their joint rates [class, xi, xj]

    def log_odds(self, votes: np.ndarray) -> np.ndarray:
        x = votes.astype(float)
        one, none = np.log(self.rates), np.log1p(-self.rates)
        out = np.log(self.prior) - np.log1p(-self.prior) + x @ (one[1] - one[0]) + (1 - x) @ (none[1] - none[0])
        for i, j, joint in self.edges:
            lift = np.log(joint / (joint.sum(2)[:, :, None] * joint.sum(1)[:, None, :]))
            out += (lift[1] - lift[0])[votes[:, i].astype(int), votes[:, j].astype(int)]
        return out

    def accuracies(self) -> np.ndarray:
        return self.prior * self.rates[1] + (1 - self.prior) * (1 - self.rates[0])


def fit_label_model(votes: np.ndarray, weight: np.ndarray, known: np.ndarray, known_y: np.ndarray, trust: float = 0.2, rounds: int = 100, information: float = 0.002) -> LabelModel:
    """EM on weighted vote patterns, none of which has a label of its own.

    Rows with known answers and classes only say which of the two latent classes is which: their rates are the start, and a Dirichlet prior worth a share of `trust`
    of all weight. The forest comes first, from the starting classes: without it EM takes two voters that err together for one good voter twice. Rates and
    joint rates are then fitted together.
    """
    x, w = votes.astype(np.int64), weight.astype(float)
    informed = bool(known_y.any() and not known_y.all())
    start = LabelModel(0.1, np.full((2, x.shape[1]), 0.5), [])
    if informed:
        q = np.stack([1 - known_y, known_y]).astype(float)
        rates = np.clip((q @ known.astype(float) + 0.5) / (q.sum(1, keepdims=True) + 1), 1e-3, 1 - 1e-3)
        start = LabelModel(float(np.clip(known_y.mean(), 0.01, 0.5)), rates, [])
    prior_n = trust * float(w.sum()) * np.array([[1 - start.prior], [start.prior]]) if informed else np.zeros((2, 1))

    def joint_of(i: int, j: int, r: np.ndarray) -> np.ndarray:
        return np.stack([np.bincount(2 * x[:, i] + x[:, j], w * share, 4).reshape(2, 2) + 0.05 for share in (1 - r, r)])

    def fitted(r: np.ndarray, edges: list[tuple[int, int]]) -> LabelModel:
        q = np.stack([w * (1 - r), w * r])
        rates = np.clip((q @ x + prior_n * start.rates + 0.05) / (q.sum(1, keepdims=True) + prior_n + 1), 1e-5, 1 - 1e-5)
        prior = float(np.clip((q[1].sum() + 1) / (w.sum() + 2), 1e-4, 0.9))
        joints = [(i, j, (lambda t: t / t.sum((1, 2), keepdims=True))(joint_of(i, j, r))) for i, j in edges]
        return LabelModel(prior, rates, joints)

    def expected(model: LabelModel) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(model.log_odds(x), -50, 50)))

    guess = expected(start) if informed else np.clip(x[:, :LEXICONS].mean(1), 0.02, 0.98)
    n_voters, found = x.shape[1], []
    for i in range(n_voters):
        for j in range(i + 1, n_voters):
            joint = joint_of(i, j, guess)
            mass = joint.sum((1, 2)) / joint.sum()
            joint /= joint.sum((1, 2), keepdims=True)
            alone = joint.sum(2)[:, :, None] * joint.sum(1)[:, None, :]
            found.append(((mass[:, None, None] * joint * np.log(joint / alone)).sum(), i, j))
    group, edges = list(range(n_voters)), []
    for strength, i, j in sorted(found, reverse=True):  # greedy forest of the strongest dependencies within a class
        if strength <= information:
            break
        if group[i] != group[j]:
            edges.append((i, j))
            group = [group[i] if g == group[j] else g for g in group]
    model = fitted(guess, edges)
    for _ in range(rounds):
        new = fitted(expected(model), edges)
        done = np.abs(new.rates - model.rates).max() < 1e-6
        model = new
        if done:
            break
    return model


def fit_linear(doc: np.ndarray, entry: np.ndarray, y: np.ndarray, prior: np.ndarray, decay: float = 0.01, rounds: int = 300) -> tuple[np.ndarray, float]:
    """Logistic regression on soft labels with 0/1 features given as (document, entry); steps scaled by each feature's curvature."""
    size = len(prior)
    weights, bias = prior.copy(), float(np.log((y.mean() + 1e-3) / (1 - y.mean() + 1e-3)))
    often = np.bincount(entry, minlength=size) / max(1, len(y))
    m, v = np.zeros(size + 1), np.zeros(size + 1)
    for t in range(1, rounds + 1):  # Adam on the whole sample
        p = 1 / (1 + np.exp(-np.clip(bias + np.bincount(doc, weights[entry], len(y)), -40, 40)))
        g = np.append(np.bincount(entry, (p - y)[doc], size) / len(y) + decay * (weights - prior) * np.maximum(often, 1 / len(y)), (p - y).mean())
        m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
        step = 0.2 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-8)
        weights, bias = weights - step[:-1], bias - step[-1]
    return weights, float(bias)


def vote_histogram(docs: DataFrame, lexicon: Lexicon) -> DataFrame:
    """pattern, n over all documents: at most 2**voters rows."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release()
        for batch in batches:
            for a, b in slices(batch.column(0)):
                key, n = np.unique(pack_votes(lexicon.votes(batch.column(0)[a:b])), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(n.astype(np.int64))], ["pattern", "n"])

    return docs.select(F.col("text").cast("string")).mapInArrow(count, "pattern bigint, n bigint").groupBy("pattern").agg(F.sum("n").alias("n"))


def train(spark: SparkSession, docs: DataFrame, labels: DataFrame, max_rows: int = 24_000) -> tuple[Lexicon, LabelModel]:
    """Learns from at most max_rows labelled rows that are not held out, and from all documents' votes."""
    rows = materialise(spark, sample_training(spark, docs, labels, max_rows), "training")
    lexicon = learn_lexicon(rows)

    def hits(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release()
        for batch in batches:
            for a, b in slices(batch.column(0)):
                column = batch.column(0)[a:b]
                doc, entry = lexicon.hits(column)
                ends = np.searchsorted(doc, np.arange(b - a + 1))
                yield pa.RecordBatch.from_arrays([batch.column(1)[a:b], pa.array(pack_votes(lexicon.votes(column))), pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(entry.astype(np.int32)))], ["toxic", "pattern", "entries"])

    seen = rows.select("text", "toxic").mapInArrow(hits, "toxic int, pattern bigint, entries array<int>").toPandas()  # max_rows at most
    n_voters = LEXICONS + len(PATTERNS)
    unpack = lambda p: ((np.asarray(p, np.int64)[:, None] >> np.arange(n_voters)) & 1).astype(np.uint8)
    histogram = vote_histogram(docs, lexicon).toPandas()  # 2**voters rows at most
    known, y = unpack(seen.pattern.to_numpy(np.int64)), seen.toxic.to_numpy(np.int64)
    model = fit_label_model(unpack(histogram.pattern.to_numpy(np.int64)), histogram.n.to_numpy(), known, y)
    if len(seen):
        posterior = 1 / (1 + np.exp(-np.clip(model.log_odds(known), -30, 30)))  # of the voters alone
        counts = seen.entries.map(len).to_numpy()
        doc, entry = np.repeat(np.arange(len(seen)), counts), np.concatenate([np.zeros(0, np.int64), *[np.asarray(e, np.int64) for e in seen.entries]])
        lexicon.weights, lexicon.bias = fit_linear(doc, entry.astype(np.int64), posterior, lexicon.prior)
    else:
        lexicon.weights, lexicon.bias = lexicon.prior * 2, -4.0
    return lexicon, model


def score(docs: DataFrame, lexicon: Lexicon) -> DataFrame:
    """doc_id, score of every whole text; null and empty texts get the score of a text without any entry."""
    cols = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))

    def rate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release()
        for batch in batches:
            total = np.full(batch.num_rows, lexicon.bias)
            for a, b in slices(batch.column(1)):
                doc, entry = lexicon.hits(batch.column(1)[a:b])
                total[a:b] += np.bincount(doc, lexicon.weights[entry], b - a)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(1 / (1 + np.exp(-np.clip(total, -40, 40))))], ["doc_id", "score"])

    return cols.mapInArrow(rate, "doc_id bigint, score double")


def toxicity(spark: SparkSession, docs: DataFrame, labels: DataFrame, threshold: float = 0.3, max_rows: int = 24_000) -> DataFrame:
    """doc_id, held_out, score (0 to 1), predicted (score >= threshold) for every row of docs, repeated rows included.

    Labels come only from rows with crc32(doc_id as text) mod 4 <> 2; a null doc_id is neither learned from nor held out. Null and empty texts get the score of a
    text without any entry; without usable labels only the common words of abuse count. Repeated rows are scored one by one, and an empty table gives no rows; other columns are ignored.
    """
    lexicon, _ = train(spark, docs, labels, max_rows)
    held = F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))
    return score(docs, lexicon).select("doc_id", held.alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def drop_toxic(spark: SparkSession, docs: DataFrame, labels: DataFrame, threshold: float = 0.3, max_rows: int = 24_000) -> DataFrame:
    """The rows of docs, with all their columns, whose score is below the threshold; no row moves between tasks."""
    lexicon, _ = train(spark, docs, labels, max_rows)
    at = docs.columns.index("text")

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release()
        for batch in batches:
            total = np.full(batch.num_rows, lexicon.bias)
            column = batch.column(at).cast(pa.string())
            for a, b in slices(column):
                doc, entry = lexicon.hits(column[a:b])
                total[a:b] += np.bincount(doc, lexicon.weights[entry], b - a)
            yield batch.filter(pa.array(1 / (1 + np.exp(-np.clip(total, -40, 40))) < threshold))

    return docs.mapInArrow(keep, docs.schema)
