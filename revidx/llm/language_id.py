"""Language identification by segmentation-marginalised unigram models.

A fixed public vocabulary of pieces is shared by all languages; each language has its own piece
probabilities. The probability of a word is the sum over all its segmentations into pieces, by a
forward pass over its characters; a text's is the product over its white-space words (pieces do
not cross white space). Each distinct word of a block of texts is scored once, by numpy over all
words of like length. Piece probabilities come from expectation-maximisation over the words of a
bounded sample of labelled texts (sample_docs per language, chosen by hash of the key).

A text that is null or holds no letter gets `und` with score 0. The score of others is the
posterior of the best language; ties go to the smaller name. Rows with a null language teach
nothing. Without any labelled row, everything is `und`. A long word is scored position by position
with its last sums carried on, in bounded memory, and learnt from in pieces of bounded size: nothing of
it is left out. Of a row's columns the carried ones are returned; equal rows give equal results.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from revidx.llm.common import drop_kept, ship, text_blocks, words_of

ship(__name__)

UNDETERMINED = "und"
START = "▁"
#: Log-probability of a character that is no piece.
UNKNOWN = math.exp(-18.0)


#: Words of more characters are scored one by one.
LONG = 256


def vocabulary(model_path: str) -> list[str]:
    """The lower-case text pieces of a public sentencepiece model."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=model_path)
    pieces = {model.id_to_piece(i) for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i))}
    return sorted({p.lower() for p in pieces} - {""})


_STEP = np.uint64(0x2545F4914F6CDD1D)
_BACK = np.uint64(pow(int(_STEP), -1, 1 << 64))
_SIEVE = np.uint64(0x9E3779B97F4A7C15)


class Lattice:
    """Finds the pieces inside words: piece ids of all substrings, by rolling hashes."""

    def __init__(self, pieces: list[str]):
        import pandas as pd

        self.longest = max(map(len, pieces))
        hashes = np.zeros(len(pieces), np.uint64)
        for i, p in enumerate(pieces):
            h = np.zeros(1, np.uint64)
            for c in p:
                h = h * _STEP + np.uint64(ord(c) + 1)
            hashes[i] = (h + np.uint64(len(p)))[0]
        assert len(np.unique(hashes)) == len(pieces)
        self.index = pd.Index(hashes.view(np.int64))
        # most substrings are no piece, and end here
        self.sieve = np.zeros(1 << 20, bool)
        self.sieve[hashes * _SIEVE >> np.uint64(44)] = True
        self.powers = np.multiply.accumulate(np.concatenate([[np.uint64(1)], np.full(self.longest, _STEP, np.uint64)]))

    def find(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(places, piece ids) of the hashes that are pieces'."""
        rows = np.flatnonzero(self.sieve[hashes * _SIEVE >> np.uint64(44)])
        ids = self.index.get_indexer(hashes[rows].view(np.int64))
        good = ids >= 0
        return rows[good], ids[good]

    def arcs(self, codes: np.ndarray):
        """Per end position j, the arcs into it: (j, length, words, piece ids; -1: a character that is no piece)."""
        n, width = codes.shape
        prefix = np.zeros((width + 1, n), np.uint64)
        for j in range(width):
            prefix[j + 1] = prefix[j] * _STEP + (codes[:, j].astype(np.uint64) + np.uint64(1))
        for j in range(1, width + 1):
            for k in range(1, min(j, self.longest) + 1):
                rows, ids = self.find(prefix[j] - prefix[j - k] * self.powers[k] + np.uint64(k))
                if k == 1:
                    every = np.full(n, -1)
                    every[rows] = ids
                    rows, ids = np.arange(n), every
                if len(rows):
                    yield j, k, rows, ids


def code_matrices(words: list[str], most_cells: int = 300_000, mark: bool = True):
    """(positions, code points) for words of one length at a time, the start mark first unless they have it."""
    lengths = np.fromiter(map(len, words), np.int64, len(words))
    order = np.argsort(lengths, kind="stable")
    cuts = np.flatnonzero(np.diff(lengths[order])) + 1
    for group in np.split(order, cuts):
        if not len(group):
            continue
        width = int(lengths[group[0]])
        step = max(1, most_cells // (width + 1))
        for at in range(0, len(group), step):
            some = group[at : at + step]
            text = "".join(words[i] for i in some)
            codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).reshape(len(some), width)
            yield some, np.concatenate([np.full((len(some), 1), ord(START), np.uint32), codes], axis=1) if mark else codes


def forward(lattice: Lattice, codes: np.ndarray, table: np.ndarray) -> np.ndarray:
    """log P of each word under each column of the table (pieces + 1 rows, the last for unknown characters)."""
    n, width = codes.shape
    ring = [np.zeros((n, table.shape[1])) for _ in range(lattice.longest + 1)]
    size = len(ring)
    shift = np.zeros((n, table.shape[1]))
    ring[0][:] = 1.0
    last = 0
    for j, k, rows, ids in lattice.arcs(codes):
        if j != last:
            if last and last % 8 == 0:  # rescale all that is still read
                top = np.maximum.reduce(ring)
                shift += np.log(top)
                for r in ring:
                    r /= top
            ring[j % size][:] = 0.0
            last = j
        back = ring[(j - k) % size]
        ring[j % size][rows] += (back if len(rows) == n else back[rows]) * table[ids]
    return np.log(ring[width % size]) + shift


def forward_long(lattice: Lattice, word: str, table: np.ndarray, block: int = 50_000) -> np.ndarray:
    """log P of one long word under each column: a block of characters at a time, the last sums carried on."""
    codes = np.frombuffer((START + word).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64) + np.uint64(1)
    keep = lattice.longest
    shift = np.zeros(table.shape[1])
    before = np.zeros((0, table.shape[1]))  # sums at the ends of the characters before the block
    for at in range(0, len(codes), block):
        lead = min(at, keep)
        part = codes[at - lead : at + block]
        n = len(part)
        up, down = (np.multiply.accumulate(np.concatenate([[np.uint64(1)], np.full(n, x, np.uint64)])) for x in (_STEP, _BACK))
        sums = np.concatenate([[np.uint64(0)], np.cumsum(part * down[1:])])
        ends, sizes, ids = [], [], []
        for k in range(1, min(keep, n) + 1):
            j = np.arange(max(k, lead + 1), n + 1)
            found, piece = lattice.find((sums[j] - sums[j - k]) * up[j] + np.uint64(k))
            if k == 1:
                every = np.full(len(j), -1)
                every[found] = piece
                found, piece = np.arange(len(j)), every
            ends.append(j[found])
            sizes.append(np.full(len(found), k))
            ids.append(piece)
        ends, sizes, ids = (np.concatenate(x) for x in (ends, sizes, ids))
        order = np.argsort(ends, kind="stable")
        ends, starts, ids = ends[order], (ends - sizes)[order], ids[order]
        cuts = np.searchsorted(ends, np.arange(lead + 1, n + 2)).tolist()
        alpha = np.zeros((n + 1, table.shape[1]))
        alpha[: lead + 1] = before[-(lead + 1) :] if at else 1.0
        for i, j in enumerate(range(lead + 1, n + 1)):
            a, b = cuts[i], cuts[i + 1]
            alpha[j] = (alpha[starts[a:b]] * table[ids[a:b]]).sum(axis=0)
            if j % 8 == 0:
                low = max(0, j - keep)
                top = alpha[low : j + 1].max(axis=0)
                alpha[low : j + 1] /= top
                shift += np.log(top)
        before = alpha[-(keep + 1) :]
    return np.log(before[-1]) + shift


def expected_counts(lattice: Lattice, codes: np.ndarray, weight: np.ndarray, column: np.ndarray, into: np.ndarray) -> None:
    """Add each word's expected piece uses, times its weight, to `into`; column: piece probabilities."""
    n, width = codes.shape
    arcs = list(lattice.arcs(codes))
    alpha, beta = np.zeros((width + 1, n)), np.zeros((width + 1, n))
    alpha[0] = beta[width] = 1.0
    # per position scaling keeps long words in range
    scale = np.ones((width + 1, n))
    by_end: dict[int, list] = {}
    for j, k, rows, ids in arcs:
        by_end.setdefault(j, []).append((k, rows, ids))
    for j in range(1, width + 1):
        run = np.ones(n)
        for k, rows, ids in sorted(by_end[j], key=lambda x: x[0]):
            # alpha[j-k] is scaled by the scales up to j-k; bring it to those up to j-1
            run = np.ones(n)
            for i in range(j - k + 1, j):
                run = run / scale[i]
            alpha[j][rows] += (alpha[j - k] * run)[rows] * column[ids]
        scale[j] = alpha[j]
        alpha[j] = 1.0
    for j in range(width, 0, -1):
        for k, rows, ids in by_end[j]:
            run = np.ones(n)
            for i in range(j - k + 1, j + 1):
                run = run / scale[i]
            flow = column[ids] * (beta[j] * run)[rows]
            beta[j - k][rows] += flow
            np.add.at(into, ids, flow * weight[rows])


@dataclass
class LanguageModel:
    languages: list[str]
    pieces: list[str]
    table: np.ndarray  # pieces + 1 rows, a column per language
    log_prior: np.ndarray


def _sample(docs: DataFrame, sample_docs: int, key: str, text: str, lang: str) -> DataFrame:
    """About sample_docs labelled rows per language, the same in every run; all of them where there are fewer."""
    labelled = docs.where(F.col(lang).isNotNull() & F.col(text).isNotNull())
    counts = {r[0]: r[1] for r in labelled.groupBy(lang).count().collect()}
    uniform = F.pmod(F.xxhash64(F.col(key), F.lit(5)), F.lit(1 << 30)) / float(1 << 30)
    share = F.lit(1.0)
    for name, n in counts.items():
        share = F.when(F.col(lang) == name, F.lit(min(1.0, sample_docs / n))).otherwise(share)
    return labelled.where(uniform < share).select(F.col(lang).alias("lang"), F.col(text).alias("text"))


def fit(docs: DataFrame, vocabulary_path: str, sample_docs: int = 600, rounds: int = 3, part: int = 200, key: str = "doc_id", text: str = "text", lang: str = "lang") -> LanguageModel:
    """Learn from a bounded sample of labelled rows: sample_docs of each language. Words, long ones in parts of so many
    characters, are counted, and expectations summed, by Spark; the driver gets pieces x languages numbers a round."""
    pieces = vocabulary(vocabulary_path)
    sample = _sample(docs, sample_docs, key, text, lang)
    words = sample.select("lang", F.explode(F.split(F.lower("text"), r"[\x20\x09-\x0D]+")).alias("word")).where("word <> ''").groupBy("lang", "word").agg(F.count("*").alias("n"))
    parts = F.regexp_extract_all(F.concat(F.lit(START), F.col("word")), F.lit(f"(?s)(.{{1,{part}}})"), F.lit(1))
    counted = words.select("lang", "n", F.explode(parts).alias("word")).persist()  # a first part has the start mark
    totals = {r[0]: r[1] for r in counted.where(F.col("word").startswith(START)).groupBy("lang").agg(F.sum("n")).collect()}
    languages = sorted(totals)
    n = len(pieces)
    table = np.full((n + 1, max(1, len(languages))), 1.0 / n)
    table[n] = UNKNOWN
    place = {x: i for i, x in enumerate(languages)}

    def expect(table):
        def run(frames):
            import pandas as pd

            drop_kept()
            lattice, sums = Lattice(pieces), {}
            for pdf in frames:
                for name, group in pdf.groupby("lang"):
                    into = sums.setdefault(name, np.zeros(n + 1))
                    words, weight = group["word"].tolist(), group["n"].to_numpy(np.float64)
                    for rows, codes in code_matrices(words, mark=False):
                        expected_counts(lattice, codes, weight[rows], table[:, place[name]], into)
            for name, into in sums.items():
                used = np.flatnonzero(into[:n] > 1e-9)
                yield pd.DataFrame({"lang": name, "piece": used, "uses": into[used]})

        return run

    for _ in range(rounds if languages else 0):
        sums = counted.repartition("lang", "word").mapInPandas(expect(table), "lang string, piece int, uses double").groupBy("lang", "piece").agg(F.sum("uses").alias("uses")).toPandas()
        uses = np.full((n, len(languages)), 0.05)
        uses[sums["piece"], sums["lang"].map(place)] += sums["uses"]
        table[:n] = uses / uses.sum(axis=0)
    counted.unpersist()
    prior = np.array([totals[x] for x in languages], float)
    return LanguageModel(languages, pieces, table, np.log(prior / prior.sum()) if languages else prior)


def _predict(model: LanguageModel, keep_text: bool):
    def run(batches):
        import pyarrow as pa
        import pyarrow.compute as pc

        drop_kept()
        lattice = Lattice(model.pieces)
        known: dict = {}
        for batch in batches:
            for block in text_blocks(batch, "text"):
                texts = pc.fill_null(block.column("text").combine_chunks().cast(pa.large_string()), "")
                lettered = pc.match_substring_regex(texts, r"\p{L}").to_numpy(zero_copy_only=False)
                offsets, words = words_of(pc.utf8_lower(texts))
                coded = pc.dictionary_encode(words)
                coded = coded.combine_chunks() if isinstance(coded, pa.ChunkedArray) else coded
                distinct = coded.dictionary.to_pylist()
                scores = np.zeros((len(distinct), len(model.languages)))
                fresh = []
                for i, w in enumerate(distinct):
                    old = known.get(w)
                    if old is None:
                        fresh.append(i)
                    else:
                        scores[i] = old
                names = [distinct[i] for i in fresh]
                got = np.zeros((len(names), len(model.languages)))
                short = [i for i, w in enumerate(names) if len(w) <= LONG]
                for rows, codes in code_matrices([names[i] for i in short]):
                    got[np.array(short)[rows]] = forward(lattice, codes, model.table)
                for i, w in enumerate(names):
                    if len(w) > LONG:
                        got[i] = forward_long(lattice, w, model.table)
                scores[fresh] = got
                if len(known) < 60_000:  # words that come again in the task
                    known.update((w, got[i].copy()) for i, w in enumerate(names) if len(w) < 8)
                which = coded.indices.to_numpy()
                total = np.tile(model.log_prior, (len(texts), 1))
                for k in range(len(model.languages)):
                    sums = np.concatenate([[0.0], np.cumsum(scores[which, k])])
                    total[:, k] += sums[offsets[1:]] - sums[offsets[:-1]]
                best = total.argmax(axis=1)
                top = total[np.arange(len(best)), best]
                score = 1.0 / np.exp(total - top[:, None]).sum(axis=1)
                names = np.array(model.languages, object)[best]
                names[~lettered] = UNDETERMINED
                score[~lettered] = 0.0
                others = [x for x in block.schema.names if x != "text" or keep_text]
                columns = [block.column(x).combine_chunks() for x in others]
                yield pa.RecordBatch.from_arrays([*columns, pa.array(names, pa.string()), pa.array(score)], [*others, "lang_pred", "score"])

    return run


def identify(docs: DataFrame, model: LanguageModel, text: str = "text", carry: tuple[str, ...] = ("doc_id",), keep_text: str | None = None) -> DataFrame:
    """The carried columns with lang_pred and score; with keep_text, the text, too, under that name. Only the text is an
    input of a prediction."""
    rows = docs.select(F.col(text).alias("text"), *[F.col(c).alias(f"c{i}") for i, c in enumerate(carry)])
    if model.languages:
        types = dict(rows.dtypes)
        schema = ", ".join(f"{c} {types[c]}" for c in rows.columns if c != "text" or keep_text) + ", lang_pred string, score double"
        rows = rows.mapInArrow(_predict(model, bool(keep_text)), schema)
    else:
        rows = rows.withColumns({"lang_pred": F.lit(UNDETERMINED), "score": F.lit(0.0)})
    kept = [F.col("text").alias(keep_text)] if keep_text else []
    return rows.select(*[F.col(f"c{i}").alias(c) for i, c in enumerate(carry)], *kept, "lang_pred", "score")
