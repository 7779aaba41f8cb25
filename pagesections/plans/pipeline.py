"""The whole method over DataFrames: lines, models of engines, and extraction by them.

Pages have engine, page_id, split, query_terms and html.  A model is one row an engine; inducing it sees only the few
sample pages, so the one shuffle by engine moves those; extraction is one narrow pass over all pages joined to models.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from .. import model
from ..config import Config
from ..operators import induce as I
from ..operators import rules as R
from ..operators.page import Page
from ..sources.scratch import kept
from ..sources.tables import sample_pages

PAGE = ["engine", "page_id", "split", "query_terms", "html"]
#: Pages rendered at a time by a worker.
FEW = 64
#: Pages of an engine that a model may be learnt from; the method compares all of them with each other.
MOST_SAMPLES = 100
#: Parts into which each engine's pages are dealt when models are too large to broadcast.
PARTS = 32


def _few(batches: Iterator[pa.RecordBatch]) -> Iterator[list[dict]]:
    for b in batches:
        for i in range(0, b.num_rows, FEW):
            yield b.slice(i, FEW).to_pylist()


def _names(schema: str) -> list[str]:
    return [x.split()[0] for x in schema.replace(">", "").split(", ")]


_KINDS = {"string": pa.string(), "long": pa.int64(), "int": pa.int32(), "array<string>": pa.list_(pa.string()), "array<int>": pa.list_(pa.int32())}


def arrow_schema(schema: str) -> pa.Schema:
    return pa.schema([(n, _KINDS[k]) for n, k in (x.split() for x in schema.split(", "))])


def render_lines(pages: DataFrame, c: Config = Config()) -> DataFrame:
    """Content lines of every page, in order; html goes no further than this."""
    schema = arrow_schema(model.LINES)

    def run(batches):
        for some in _few(batches):
            rows = []
            for r in some:
                p = Page(r["page_id"], r["html"], r["query_terms"], c)
                for x, clean in zip(p.lines, p.clean):
                    rows.append((r["engine"], r["page_id"], r["split"], x.no, x.type, x.x, list(x.attrs), x.text, clean, x.signature, [s for _, s in x.path], x.href))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(col, f.type) for col, f in zip(zip(*rows), schema)], schema=schema)

    return pages.select(*PAGE).mapInArrow(run, model.LINES)


def by_engine(pages: DataFrame) -> DataFrame:
    """Pages dealt by engine over all shuffle partitions: few bytes but much work each, so they are not to be coalesced."""
    return pages.select(*PAGE).repartition(int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions")), "engine")


def induce(pages: DataFrame, c: Config = Config()) -> DataFrame:
    """One model an engine from its sample pages; pass the samples only (see sample_pages), as they are held together."""

    def run(t: pa.Table) -> pa.Table:
        if t.num_rows > MOST_SAMPLES:
            raise ValueError(f"{t.num_rows} pages of one engine; choose sample pages first")
        rows = sorted(t.to_pylist(), key=lambda r: r["page_id"])
        made = I.induce_pages([Page(r["page_id"], r["html"], r["query_terms"], c) for r in rows], c)
        out = [(rows[0]["engine"], json.dumps(made["rules"]), json.dumps(made["families"]), json.dumps(made["stops"]), len(made["rules"]), len(made["families"]), len(rows), made["edges"], made["cliques"])]
        schema = arrow_schema(model.RULES)
        return pa.Table.from_arrays([pa.array(col, f.type) for col, f in zip(zip(*out), schema)], schema=schema)

    return by_engine(pages).groupBy("engine").applyInArrow(run, model.RULES)


def with_models(pages: DataFrame, models: DataFrame, c: Config = Config(), broadcast: bool | None = None) -> DataFrame:
    """Pages with their engine's model.  Unless told, the models are written down and measured: up to
    ``rule_broadcast_mb`` they are broadcast and no page moves; beyond, an engine's pages are dealt over PARTS parts,
    so that a giant engine is no single task, and each part meets a copy of the model."""
    m = models.select("engine", "rules", "families", "stops")
    p = pages.select(*PAGE)
    if broadcast is None:
        m = kept(m, "models")
        size = m.agg(F.sum(F.length("rules") + F.length("families") + F.length("stops") + F.length("engine"))).first()[0] or 0
        broadcast = size <= c.rule_broadcast_mb * 1_000_000
    if broadcast:
        return p.join(F.broadcast(m), "engine")
    m = m.withColumn("_part", F.explode(F.sequence(F.lit(0), F.lit(PARTS - 1))))
    return p.withColumn("_part", F.pmod(F.hash("page_id"), F.lit(PARTS))).join(m, ["engine", "_part"]).drop("_part")


def extract(pages: DataFrame, models: DataFrame, c: Config = Config(), broadcast: bool | None = None) -> DataFrame:
    """Records of every page by its engine's model (see with_models for how they meet)."""
    schema = arrow_schema(model.RECORDS)

    def run(batches):
        known: dict = {}
        for some in _few(batches):
            rows = []
            for r in some:
                key = r["engine"]
                if key not in known:
                    if len(known) > 1000:
                        known.clear()
                    known[key] = {k: json.loads(r[k]) for k in ("rules", "families", "stops")}
                p = Page(r["page_id"], r["html"], r["query_terms"], c)
                found = [s for s in R.extract(p, known[key]) if len(s.records) >= c.min_records]
                for no, label, k, a, b, title, href, snippet in I.as_rows(p, found):
                    rows.append((key, r["page_id"], r["split"], no, label, found[no].origin, k, a, b, title, href, snippet, " ".join(x.text for x in p.lines[a : b + 1])))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(col, f.type) for col, f in zip(zip(*rows), schema)], schema=schema)

    return with_models(pages, models, c, broadcast).select(*PAGE, "rules", "families", "stops").mapInArrow(run, model.RECORDS)


def stage_sections(pages: DataFrame, c: Config = Config(), stage: str = "final") -> DataFrame:
    """Sections of sample pages after a stage: 'patterns', 'markers' or 'final'; records as rows."""
    from ..operators import markers as M
    from ..operators import patterns

    cols = "engine string, page_id long, origin string, section_no int, record_no int, lo int, hi int, seps string"

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        ps = [Page(r.page_id, r.html, list(r.query_terms), c) for r in pdf.sort_values("page_id").itertuples()]
        if stage == "patterns":
            found = {p.id: patterns.mine(p) for p in ps}
        elif stage == "markers":
            marks = M.marker_lines(ps, c)
            found = {p.id: M.marker_sections(p, M.without_repeats(p, marks[p.id], patterns.mine(p))) for p in ps}
        else:
            found, _ = I.page_sections(ps, c)
        rows = [(pdf["engine"].iloc[0], p.id, s.origin, i, k, a, b, ",".join(sorted(s.seps))) for p in ps for i, s in enumerate(found[p.id]) for k, (a, b) in enumerate(s.records or [(s.lo, s.hi)])]
        return pd.DataFrame(rows, columns=[x.split()[0] for x in cols.split(", ")])

    return by_engine(pages).groupBy("engine").applyInPandas(run, cols)


class Model:
    """Models of engines, kept as Parquet: induced once, used on any number of pages."""

    def __init__(self, rows: DataFrame):
        self.rows = rows

    @classmethod
    def learn(cls, pages: DataFrame, c: Config = Config()) -> "Model":
        return cls(induce(sample_pages(pages, c.samples), c))

    def save(self, path: str) -> None:
        self.rows.write.mode("overwrite").parquet(path)

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> "Model":
        return cls(spark.read.parquet(path))

    def extract(self, pages: DataFrame, c: Config = Config()) -> DataFrame:
        return extract(pages, self.rows, c)
