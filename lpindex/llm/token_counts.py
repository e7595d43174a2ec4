"""Token counts by trie-shared dynamic programming.

The distinct pre-tokens of a batch form a trie, walked in order: only the path to the current
pre-token is held.  Each trie node's unigram forward score (the best total score of pieces that spell the
prefix) and its token count are computed once, however many pre-tokens share the prefix; at terminal nodes
the count is stored.  A text's count is the sum over its pre-tokens.

Documents never leave their partition: there is no shuffle and nothing to collect.  A task keeps up
to ``most_terminals`` counts for later batches and starts afresh beyond that, which costs time and changes no result.

Defined results: null and empty texts have no tokens; equal rows get equal results; unknown
characters count as their UTF-8 bytes.  Input columns named like a result are replaced.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lpindex.llm import pieces as P
from lpindex.llm.common import clear, small_batches

RESULTS = ("n_pretokens", "n_tokens")


def count_terminals(tokens: list[str], pieces: P.Pieces) -> dict[str, int]:
    """Token counts of distinct pre-tokens: one forward score for each node of their trie."""
    score, ends, longest, unknown = pieces.score, pieces.ends, pieces.longest, pieces.unknown
    best, count, counts, last = [0.0], [0], {}, ""
    for token in sorted(tokens):
        n, same = min(len(token), len(last)), 0
        while same < n and token[same] == last[same]:
            same += 1
        del best[same + 1 :], count[same + 1 :]
        for e in range(same + 1, len(token) + 1):
            top, tokens_of = None, 0
            for b in range(e - 1, max(-1, e - 1 - longest), -1):
                part = token[b:e]
                s = score.get(part)
                if s is not None:
                    # Towards longer pieces: they win ties.
                    if top is None or best[b] + s >= top:
                        top, tokens_of = best[b] + s, count[b] + 1
                elif b == e - 1:
                    top, tokens_of = best[b] + unknown, count[b] + len(part.encode())
                if part not in ends:
                    break
            best.append(top)
            count.append(tokens_of)
        counts[token] = count[-1]
        last = token
    return counts


def count_tokens(docs: DataFrame, text: str = "text", model: str = P.MODEL, keep: list[str] | None = None, most_terminals: int = 300_000) -> DataFrame:
    """``docs`` with n_pretokens and n_tokens."""
    small_batches(docs.sparkSession)
    shipped = docs.sparkSession.sparkContext.broadcast(P.load(model))
    body = F.col(text).alias("__text")
    out = clear(docs.select("*", body), *RESULTS)
    columns = [c for c in out.columns if c != "__text" and (keep is None or c in keep)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces, known = shipped.value, {}
        find = re.compile(pieces.pattern).findall
        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                part = batch.slice(lo, 512)
                split = [find(" " + t) if t else [] for t in part.column(part.num_columns - 1).to_pylist()]
                if len(known) > most_terminals:
                    known = {}
                new = set().union(*split) - known.keys()
                known.update(count_terminals(list(new), pieces))
                sums = [sum(map(known.__getitem__, s)) for s in split]
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], pa.array(map(len, split), pa.int64()), pa.array(sums, pa.int64())], names=[*part.schema.names[:-1], *RESULTS])

    source = out.select(*columns, "__text")
    from pyspark.sql import types as T

    schema = T.StructType([*source.drop("__text").schema.fields, *[T.StructField(r, T.LongType()) for r in RESULTS]])
    return source.mapInArrow(run, schema)
