"""Language identification by interpolated Kneser-Ney character models, one for each language.

Texts become lower-case letters with single blanks between words. Counts of character 4-grams are gathered from all training
documents; continuation counts, discounts and back-off weights follow from them. The models are sorted arrays of 64-bit
hashes with a column of log probabilities for each language. A text gets the language of the lowest cross-entropy per
character; it counts as rejected where that is higher than what nearly all training texts of the language have.

A model that a Python process can hold is broadcast. A larger one stays in tables: each distinct 4-gram of the scored texts
gets its log probabilities once by joins, the most frequent ones are broadcast, and what texts have of the others is joined. Both
give the same results.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamtruss.llm.bpe import LETTER, _classes
from streamtruss.llm.common import HashIndex, cut, fold, mix, steps

ORDER = 4
#: Counts of (language, 4-gram), and numbers (4-grams times languages), of a model in memory; larger ones stay in tables.
MOST_GRAMS, MOST_CELLS = 1_000_000, 16_000_000
#: Share of a language's training texts that calibration accepts, and the slack added, in nats a character.
ACCEPT, ACCEPT_SLACK = 0.995, 0.15
#: Gathered counts after which a task sends on what it has.
FLUSH_GRAMS = 400_000
#: Characters of evidence that the score takes into account at most.
EVIDENCE = 20

_FACTORS = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93], dtype=np.uint64)


def letters_of(texts: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Code points of all texts, where each text's characters begin (after ORDER - 1 blanks of padding), and end."""
    pad = " " * (ORDER - 1)
    lowered = [pad + (t or "").lower() + " " for t in texts]
    points = np.frombuffer("".join(lowered).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    keep = _classes()[points] == LETTER
    where = np.cumsum([0] + [len(t) for t in lowered])
    has = np.concatenate(([0], np.cumsum(keep)))
    empty = has[where[1:]] == has[where[:-1]]
    points = np.where(keep, points, np.uint32(32))
    keep[1:] |= keep[:-1]  # one blank behind each word
    for i in range(ORDER - 1):
        keep[where[:-1] + i] = True
    kept = np.concatenate(([0], np.cumsum(keep)))
    begin, end = kept[where[:-1]] + ORDER - 1, kept[where[1:]]
    return points[keep], begin, np.where(empty, begin, end)


def _hash(columns: list[np.ndarray]) -> np.ndarray:
    """Hash of the n-grams whose characters, first to last, are the columns."""
    with np.errstate(over="ignore"):
        h = np.full(len(columns[0]), len(columns), dtype=np.uint64)
        for c, f in zip(columns, _FACTORS, strict=False):
            h += (c.astype(np.uint64) + np.uint64(1)) * f
        return mix(h)


class Level:
    """n-grams of one length: log probability in each language where seen at all, else back-off from the context."""

    def __init__(self, grams: np.ndarray, counts: np.ndarray, lower: Level | None, letters: int):
        n = grams.shape[1]
        once, twice = (counts == 1).sum(axis=0), (counts == 2).sum(axis=0)
        discount = np.where(once + twice > 0, np.clip(once / np.maximum(once + 2 * twice, 1), 0.1, 0.9), 0.5)
        context = _hash(list(grams[:, :-1].T)) if n > 1 else np.zeros(len(grams), dtype=np.uint64)
        keys, at = np.unique(context, return_inverse=True)
        total, kinds = np.zeros((len(keys), counts.shape[1])), np.zeros((len(keys), counts.shape[1]))
        np.add.at(total, at, counts)
        np.add.at(kinds, at, counts > 0)
        back = np.where(total > 0, discount * kinds / np.maximum(total, 1), 1.0)
        below = np.exp(lower.log_p[lower.index.find(_hash(list(grams[:, 1:].T)))]) if lower else np.full(counts.shape, 1.0 / (letters + 1))
        p = np.maximum(counts - discount, 0) / np.maximum(total[at], 1) + back[at] * below
        self.n, self.lower = n, lower
        self.index, self.log_p = HashIndex(_hash(list(grams.T))), np.log(p)
        self.contexts, self.log_back = HashIndex(keys), np.log(back)
        self.floor = np.log(1.0 / (letters + 1))

    def log_prob(self, columns: list[np.ndarray]) -> np.ndarray:
        """Of each n-gram given as columns, in every language."""
        found = self.index.find(_hash(columns))
        out = self.log_p[found]
        miss = np.flatnonzero(found < 0)
        if len(miss):
            rest = [c[miss] for c in columns]
            low = self.lower.log_prob(rest[1:]) if self.lower else np.full((len(miss), self.log_p.shape[1]), self.floor)
            at = self.contexts.find(_hash(rest[:-1]) if self.n > 1 else np.zeros(len(miss), dtype=np.uint64))
            out[miss] = low + np.where((at >= 0)[:, None], self.log_back[at], 0.0)
        return out


class Model:
    """Language models from counts of (language, 4-gram)."""

    def __init__(self, rows: list[tuple[str, str, int]]):
        self.languages = sorted({r[0] for r in rows})
        if not rows:
            return
        code = {name: i for i, name in enumerate(self.languages)}
        texts = sorted({r[1] for r in rows})
        at = {g: i for i, g in enumerate(texts)}
        grams = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), dtype=np.uint32).reshape(-1, ORDER)
        counts = np.zeros((len(texts), len(self.languages)))
        for language, gram, n in rows:
            counts[at[gram], code[language]] += n
        tables = [(grams, counts)]
        while tables[-1][0].shape[1] > 1:  # a shorter gram counts the characters before it
            g, c = tables[-1]
            short, where = np.unique(g[:, 1:], axis=0, return_inverse=True)
            kinds = np.zeros((len(short), c.shape[1]))
            np.add.at(kinds, where.ravel(), c > 0)
            tables.append((short, kinds))
        level = None
        for g, c in reversed(tables):
            level = Level(g, c, level, len(tables[-1][0]))
        self.top = level

    def cross_entropy(self, texts: list) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """For runs of texts: the index of the first, nats a character in each language, and lengths (0: no letter)."""
        for first, some in steps(texts, max(1 << 14, (1 << 20) // max(4, len(self.languages)))):
            points, begin, end = letters_of(some)
            length = end - begin
            total = np.zeros((len(some), len(self.languages)))
            has = np.flatnonzero(length)
            if len(has) and self.languages:
                at = np.concatenate([np.arange(a, b) for a, b in zip(begin[has], end[has], strict=True)])
                log_p = self.top.log_prob([points[at - i] for i in range(ORDER - 1, -1, -1)])
                total[has] = -np.add.reduceat(log_p, np.concatenate(([0], np.cumsum(length[has])[:-1]))) / length[has, None]
            yield first, total, length


def count_grams(docs: DataFrame, text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """(lang, gram, n) over all rows with a language and a text; equal counts of one task meet before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list] = {}
        rows: dict[str, int] = {}

        def out(language: str) -> pa.RecordBatch:
            rows.pop(language)
            hashes, grams, n = (np.concatenate(x) for x in zip(*held.pop(language), strict=True))
            _, at, which = np.unique(hashes, return_index=True, return_inverse=True)
            total = np.bincount(which, weights=n).astype(np.int64)
            flat = grams[at].astype("<u4").tobytes().decode("utf-32-le", "surrogatepass")
            return pa.RecordBatch.from_arrays([pa.array([language] * len(at), pa.string()), pa.array([flat[i : i + ORDER] for i in range(0, len(flat), ORDER)], pa.string()), pa.array(total)], names=["lang", "gram", "n"])

        for batch in batches:
            texts, languages = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for language in sorted(set(languages)):
                for _, some in steps([t for t, x in zip(texts, languages, strict=True) if x == language]):
                    points, begin, end = letters_of(some)
                    at = np.concatenate([np.arange(a, b) for a, b in zip(begin, end, strict=True)])
                    columns = [points[at - i] for i in range(ORDER - 1, -1, -1)]
                    hashes, first, n = np.unique(_hash(columns), return_index=True, return_counts=True)
                    held.setdefault(language, []).append((hashes, np.stack(columns, axis=1)[first], n))
                    rows[language] = rows.get(language, 0) + len(hashes)
                    if sum(rows.values()) > FLUSH_GRAMS:
                        yield out(max(rows, key=rows.get))
        for language in list(held):
            yield out(language)

    some = docs.where(F.col(text_col).isNotNull() & F.col(lang_col).isNotNull()).select(text_col, lang_col)
    return some.mapInArrow(run, "lang string, gram string, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))


class Tables:
    """Models of any size: probabilities of the (language, n-gram) seen and back-off weights of contexts, one table a length."""

    def __init__(self, counts: DataFrame, languages: list[str]):
        self.languages = languages
        codes = counts.sparkSession.createDataFrame(list(enumerate(languages)), "code int, lang string")
        levels = [counts.join(F.broadcast(codes), "lang").select("code", "gram", F.col("n").cast("double").alias("c"))]  # one row a language
        for n in range(ORDER - 1, 0, -1):
            levels.append(cut(levels[-1].groupBy("code", F.substring("gram", 2, n).alias("gram")).agg(F.count("*").cast("double").alias("c")), "level"))
        self.floor = 1.0 / (levels[-1].select("gram").distinct().count() + 1)
        self.seen, self.backs = [], []
        below = None
        for n, level in enumerate(reversed(levels), 1):
            some = level.groupBy("code").agg(F.count_if(F.col("c") == 1).alias("one"), F.count_if(F.col("c") == 2).alias("two"))
            share = F.least(F.greatest(F.col("one") / F.greatest(F.col("one") + 2 * F.col("two"), F.lit(1)), F.lit(0.1)), F.lit(0.9))
            some = some.select("code", F.when(F.col("one") + F.col("two") > 0, share).otherwise(0.5).alias("discount"))
            parts = level.select("code", "gram", "c", F.substring("gram", 1, n - 1).alias("context"), F.substring("gram", 2, n - 1).alias("rest"))
            backs = parts.groupBy("code", "context").agg(F.sum("c").alias("total"), F.count("*").alias("kinds")).join(F.broadcast(some), "code")
            backs = cut(backs.select("code", "context", "total", "discount", (F.col("discount") * F.col("kinds") / F.col("total")).alias("back")), "backs")
            parts = parts.join(backs, ["code", "context"])
            parts = parts.join(below, ["code", "rest"]) if below else parts.withColumn("low", F.lit(self.floor))
            p = F.greatest(F.col("c") - F.col("discount"), F.lit(0.0)) / F.col("total") + F.col("back") * F.col("low")
            seen = cut(parts.select("code", "gram", p.alias("p")), "seen")
            below = seen.select("code", F.col("gram").alias("rest"), F.col("p").alias("low"))
            self.seen.append(seen.groupBy("gram").agg(F.map_from_entries(F.collect_list(F.struct("code", "p"))).alias("p")))  # at most one entry a language
            self.backs.append(backs.groupBy("context").agg(F.map_from_entries(F.collect_list(F.struct("code", "back"))).alias("back")))

    def resolve(self, grams: DataFrame) -> DataFrame:
        """(gram, log_p) of distinct 4-grams: log probabilities in the order of the languages."""
        wanted = [grams.select("gram")]
        for n in range(ORDER - 1, 0, -1):
            wanted.append(cut(wanted[-1].select(F.substring("gram", 2, n).alias("gram")).distinct(), "wanted"))
        below = None
        for n, (some, seen, backs) in enumerate(zip(reversed(wanted), self.seen, self.backs, strict=True), 1):
            known = some.withColumns({"context": F.substring("gram", 1, n - 1), "rest": F.substring("gram", 2, n - 1)}).join(seen, "gram", "left").join(backs, "context", "left")
            known = known.join(below, "rest") if below else known.withColumn("low", F.array_repeat(F.lit(self.floor), len(self.languages)))
            value = F.transform("low", lambda x, i: F.coalesce(F.try_element_at("p", i), x * F.coalesce(F.try_element_at("back", i), F.lit(1.0))))
            done = cut(known.select("gram", value.alias("value")), "resolved")
            below = done.select(F.col("gram").alias("rest"), F.col("value").alias("low"))
        return done.select("gram", F.transform("value", F.ln).alias("log_p"))


def train(docs: DataFrame, text_col: str = "text", lang_col: str = "lang") -> Model | Tables:
    """A model of all rows with a language and a text: in memory if it fits there by MOST_GRAMS and MOST_CELLS, else in tables."""
    counts = cut(count_grams(docs, text_col, lang_col), "grams")
    n, languages = counts.agg(F.count("*"), F.collect_set("lang")).first()  # names of languages
    cells = n * len(languages)
    if n <= MOST_GRAMS and (cells <= MOST_CELLS or counts.select("gram").distinct().count() * len(languages) <= MOST_CELLS):
        rows = counts.toPandas()
        return Model(list(zip(rows["lang"], rows["gram"], rows["n"], strict=True)))
    return Tables(counts, sorted(languages))


def score(docs: DataFrame, model: Model | Tables, id_col: str = "doc_id", text_col: str = "text", keep: tuple = ()) -> DataFrame:
    """(id, lang_pred, score, nats, *keep) of every row, from its whole text alone.

    nats is the cross-entropy per character in lang_pred. A null text, one without a letter, or a model without
    languages gives und, score 0 and null nats.
    """
    if isinstance(model, Tables):
        return _score_by_tables(docs, model, id_col, text_col, keep)
    fields = [docs.schema[c] for c in (id_col, *keep)]
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in fields] + ["lang_pred string", "score double", "nats double"])
    share = docs.sparkSession.sparkContext.broadcast(model)  # bounded by MOST_GRAMS and MOST_CELLS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = share.value
        for batch in batches:
            language, value, nats = [], [np.zeros(0)], [np.zeros(0)]
            for _, ce, length in model.cross_entropy(batch.column(len(fields)).to_pylist()):
                if not model.languages:
                    ce = np.zeros((len(ce), 1))
                    length = np.zeros_like(length)
                best = ce.argmin(axis=1)
                low = ce[np.arange(len(ce)), best]
                language += [model.languages[b] if n else "und" for b, n in zip(best, length, strict=True)]
                odds = np.exp(-np.clip((ce - low[:, None]) * np.minimum(length, EVIDENCE)[:, None], 0, 700)).sum(axis=1)
                value.append(np.where(length > 0, 1.0 / odds, 0.0))
                nats.append(np.where(length > 0, low, np.nan))
            n = np.concatenate(nats)
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(fields)], pa.array(language, pa.string()), pa.array(np.concatenate(value)), pa.array(n, mask=np.isnan(n))], names=[*batch.schema.names[: len(fields)], "lang_pred", "score", "nats"])

    return docs.select(*[f.name for f in fields], text_col).mapInArrow(run, schema)


def _score_by_tables(docs: DataFrame, model: Tables, id_col: str, text_col: str, keep: tuple) -> DataFrame:
    """score() with a model that no process can hold."""
    spark, own = docs.sparkSession, [id_col, *keep]
    width = len(model.languages)
    texts = docs.select(*[F.col(c).alias(f"own{i}") for i, c in enumerate(own)], F.col(text_col).alias("text"))
    uses = cut(count_grams(texts.withColumn("lang", F.lit("")), "text", "lang"), "uses")
    table = cut(model.resolve(uses).join(uses.select("gram", F.floor(F.log2("n")).alias("often")), "gram"), "log-p")
    room, least = MOST_CELLS // 4 // width, 64
    for r in table.groupBy("often").count().orderBy(F.desc("often")).collect():  # 64 rows at most
        if (room := room - r["count"]) < 0:
            break
        least = r["often"]
    head = table.where(F.col("often") >= least).select("gram", "log_p").toArrow()  # bounded by MOST_CELLS
    points = np.frombuffer("".join(head.column("gram").to_pylist()).encode("utf-32-le"), dtype=np.uint32).reshape(-1, ORDER)
    log_p = np.concatenate([np.zeros(0), *[c.flatten().to_numpy() for c in head.column("log_p").chunks]]).reshape(-1, width)
    share = spark.sparkContext.broadcast((HashIndex(_hash(list(points.T))), np.concatenate((log_p, np.zeros((1, width))))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index, log_p = share.value
        for batch in batches:
            for first, some in steps(batch.column(len(own)).to_pylist(), max(1 << 14, (1 << 20) // max(4, width))):
                points, begin, end = letters_of(some)
                length = end - begin
                at = np.concatenate([np.arange(a, b) for a, b in zip(begin, end, strict=True)])
                columns = [points[at - i] for i in range(ORDER - 1, -1, -1)]
                hashes, text = _hash(columns), np.repeat(np.arange(len(some)), length)
                found = index.find(hashes)
                total, has = np.zeros((len(some), width)), np.flatnonzero(length)
                if len(has):
                    total[has] = np.add.reduceat(log_p[found], np.concatenate(([0], np.cumsum(length[has])[:-1])))  # -1 is the row of zeros
                rest = np.flatnonzero(found < 0)
                rest = rest[np.lexsort((hashes[rest], text[rest]))]
                fresh = np.flatnonzero(np.concatenate(([True], (hashes[rest][1:] != hashes[rest][:-1]) | (text[rest][1:] != text[rest][:-1]))) if len(rest) else np.zeros(0, dtype=bool))
                n = np.diff(np.append(fresh, len(rest)))
                rest = rest[fresh]
                flat = np.stack(columns, axis=1)[rest].astype("<u4").tobytes().decode("utf-32-le", "surrogatepass")
                offsets = pa.array(np.searchsorted(text[rest], np.arange(len(some) + 1)).astype(np.int32))
                grams = pa.ListArray.from_arrays(offsets, pa.array([flat[i : i + ORDER] for i in range(0, len(flat), ORDER)], pa.string()))
                sums = pa.ListArray.from_arrays(pa.array(np.arange(0, total.size + 1, width, dtype=np.int32)), pa.array(total.ravel()))
                mine = batch.slice(first, len(some)).columns[: len(own)]
                yield pa.RecordBatch.from_arrays([*mine, pa.array(length.astype(np.int64)), sums, grams, pa.ListArray.from_arrays(offsets, pa.array(n.astype(np.int64)))], names=[*[f"own{i}" for i in range(len(own))], "length", "sums", "grams", "n"])

    schema = ", ".join([f"own{i} {docs.schema[c].dataType.simpleString()}" for i, c in enumerate(own)] + ["length long, sums array<double>, grams array<string>, n array<long>"])
    first = cut(texts.mapInArrow(run, schema).withColumn("row", F.monotonically_increasing_id()), "sums")
    rest = first.select("row", F.explode(F.arrays_zip("grams", "n")).alias("x")).select("row", F.col("x.grams").alias("gram"), F.col("x.n").alias("n"))
    rest = rest.join(table.where(F.col("often") < least).select("gram", "log_p"), "gram")  # frequent grams, the hot keys, aren't among them
    more = rest.groupBy("row").agg(*[F.sum(F.col("n") * F.col("log_p")[i]).alias(f"s{i}") for i in range(width)]).select("row", F.array(*[f"s{i}" for i in range(width)]).alias("more"))
    ce = F.zip_with("sums", F.coalesce("more", F.array_repeat(F.lit(0.0), width)), lambda a, b: -(a + b) / F.greatest("length", F.lit(1)))
    out = first.drop("grams", "n").join(more, "row", "left").withColumn("ce", ce).withColumn("low", F.array_min("ce"))
    odds = F.aggregate("ce", F.lit(0.0), lambda s, x: s + F.exp(-F.least((x - F.col("low")) * F.least("length", F.lit(EVIDENCE)), F.lit(700.0))))
    name = F.element_at(F.array(*[F.lit(x) for x in model.languages]), F.array_position("ce", F.col("low")).cast("int"))
    some = F.col("length") > 0
    return out.select(*[F.col(f"own{i}").alias(c) for i, c in enumerate(own)], F.when(some, name).otherwise("und").alias("lang_pred"), F.when(some, 1 / odds).otherwise(0.0).alias("score"), F.when(some, F.col("low")).alias("nats"))


def identify(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """(id, held_out, lang_pred, score, rejected) of every row.

    Learns from the rows with a language outside the held-out fold. rejected marks texts whose cross-entropy is above the
    calibrated limit of the predicted language; und counts as rejected. Rows without an id are never held out.
    """
    held = F.coalesce(fold(id_col) == 0, F.lit(False))
    model = train(docs.where(~held), text_col, lang_col)
    named = docs.select(F.col(id_col), F.col(text_col), F.when(~held, F.col(lang_col)).alias("_taught"), held.alias("held_out"))
    scored = cut(score(named, model, id_col, text_col, keep=("_taught", "held_out")), "languages")
    limits = scored.where("_taught = lang_pred AND nats IS NOT NULL").groupBy("lang_pred").agg((F.percentile_approx("nats", ACCEPT, 1000) + ACCEPT_SLACK).alias("most"))
    rejected = F.coalesce(F.col("nats") > F.col("most"), F.lit(True))
    return scored.join(F.broadcast(limits), "lang_pred", "left").select(id_col, "held_out", "lang_pred", "score", rejected.alias("rejected"))  # limits: one row a language
