"""Functions on packed structures: per shard, per value and as aggregates; all take Arrow batches but one."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from symrank.kernels import vectors
from symrank.kernels.bits import Work, dump, load
from symrank.kernels.shard import concatenated, suffix_order, transform

from . import sizing


def bwt_rows(docs: DataFrame) -> DataFrame:
    """(shard, pos, glyph) from (shard, doc_id, text): the transform of each shard, made in one task, by characters."""

    def run(key, rows):
        texts = [t for _, t in sorted(zip(rows.column("doc_id").to_pylist(), rows.column("text").to_pylist()))]
        codes, alphabet, doc = concatenated(texts, "char")
        s = transform(codes, suffix_order(codes, doc, len(alphabet) + 1))
        glyphs = np.array(["", *(chr(c) for c in alphabet)], object)
        return pa.table({"shard": pa.array([key[0].as_py()] * len(s), pa.int64()), "pos": np.arange(len(s)), "glyph": pa.array(glyphs[s], pa.string())})

    return docs.where("text is not null").select("shard", "doc_id", "text").groupBy("shard").applyInArrow(run, "shard long, pos long, glyph string")


def _bwt(texts: pd.Series) -> pd.Series:
    out = []
    for t in texts:
        if t is None:
            out.append(None)
            continue
        codes, alphabet, doc = concatenated([t], "char")
        s = transform(codes, suffix_order(codes, doc, len(alphabet) + 1))
        out.append("".join("\0" if c == 0 else chr(alphabet[c - 1]) for c in s))
    return pd.Series(out)


def bwt_string(c):
    """Transform of one short text; U+0000 stands for the terminator. Null stays null."""
    return F.pandas_udf(_bwt, "string")(c)


def packed(structure: str):
    """An aggregate that stores a set of longs as bytes."""

    def pack(x: pd.Series) -> bytes:
        x = np.unique(x.to_numpy(np.int64))
        m = int(x[-1]) + 1 if len(x) else 1
        return structure.encode() + b"\0" + dump(vectors.build(structure, x, m).arrays())

    pack.__annotations__ = {"x": pd.Series, "return": bytes}
    return F.pandas_udf(pack, "binary")


def ef_pack(c):
    return packed("ef_trimmed")(c)


def zs_pack(c):
    return packed("zs")(c)


def pu_pack(c):
    return packed("pu")(c)


def _asked(ask):
    """A function on (stored set, number). ask: the set and all its numbers in a batch -> answers, -1 for none."""

    def run(blob: pd.Series, at: pd.Series) -> pd.Series:
        out, places = np.full(len(blob), -1, np.int64), {}
        known = np.flatnonzero((blob.notna() & at.notna()).to_numpy())
        for k in known.tolist():
            places.setdefault(bytes(blob.iat[k]), []).append(k)
        for raw, ks in places.items():
            name, _, body = raw.partition(b"\0")
            v = vectors.restore(name.decode(), load(body))
            out[ks] = ask(v, at.iloc[ks].to_numpy(np.int64))
        return pd.Series(out, dtype="Int64").mask(out < 0)

    run.__annotations__ = {"blob": pd.Series, "at": pd.Series, "return": pd.Series}
    return F.pandas_udf(run, "long")


def _where(ok: np.ndarray, found) -> np.ndarray:
    """Answers to the requests that are ok, -1 for the others."""
    out = np.full(len(ok), -1, np.int64)
    if ok.any():
        out[ok] = found(ok)
    return out


def _rank(v, i):
    return v.rank(np.clip(i, 0, v.m), Work())


def _select(v, k):
    return _where((k >= 0) & (k < v.n), lambda ok: v.select(k[ok], Work()))


def bv_rank(blob, i):
    """Members below i of a stored set."""
    return _asked(_rank)(blob, i)


def bv_count(blob):
    """Members of a stored set."""
    return _asked(lambda v, i: np.full(len(i), v.n))(blob, F.lit(0))


def bv_select(blob, k):
    """The k-th member, from 0; null if there is none."""
    return _asked(_select)(blob, k)


def bv_predecessor(blob, i):
    return _asked(lambda v, x: _where(x >= 0, lambda ok: vectors.predecessor(v, x[ok], Work())))(blob, i)


def bv_successor(blob, i):
    return _asked(lambda v, x: _where(x < v.m, lambda ok: vectors.successor(v, np.maximum(x[ok], 0), Work())))(blob, i)


@F.udtf(returnType="start: long")
class Occurrences:
    """Starts, from 0, of all overlapping occurrences of a pattern in a text."""

    def eval(self, text: str, pattern: str):
        if text and pattern:
            at = text.find(pattern)
            while at >= 0:
                yield (at,)
                at = text.find(pattern, at + 1)


def register(spark: SparkSession) -> None:
    """Makes the functions known to SQL."""
    spark.udf.register("lg_binomial", lambda m, n: None if m is None or n is None else float(sizing.lg_binomial(int(m), int(n))), "double")
    spark.udf.register("bwt_string", F.pandas_udf(_bwt, "string"))
    spark.udf.register("bv_rank", _asked(_rank))
    spark.udf.register("bv_select", _asked(_select))
    spark.udf.register("ef_pack", packed("ef_trimmed"))
    spark.udf.register("zs_pack", packed("zs"))
    spark.udf.register("pu_pack", packed("pu"))
    spark.udtf.register("occurrences", Occurrences)
