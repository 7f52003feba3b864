"""From a job document to a training: which workers take part, which columns each has, and the run itself."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.grow import Ledger, train, train_sites
from ..operators.lists import AttributeSpec, infer_attributes, with_record_id
from ..operators.model import TreeModel
from ..operators.placement import assign_attributes
from ..sources import DataSource, open_source
from .jobs import Catalogue, InvalidDocument, match, parse_document, validate


@dataclass(frozen=True)
class TrainPlan:
    """A training as the coordinator has decided it. Without sites the tree grows on the source as it is."""

    source: DataSource
    label: str
    attributes: tuple[AttributeSpec, ...]
    sites: dict[str, list[AttributeSpec]]
    locations: dict[str, str]
    private: bool = False
    options: dict = field(default_factory=dict)

    def run(self, spark: SparkSession, ledger: Ledger | None = None) -> TreeModel:
        """The plan's tree. Private sites read their own columns and the label only, and are joined on nothing but probe ids."""
        df = open_source(spark, self.source)
        if not self.private:
            return train(df, self.label, list(self.attributes), ledger, **self.options)
        rows = df if "rid" in df.columns else with_record_id(df, "dense")
        frames = {site: rows.select("rid", self.label, *(s.name for s in own)) for site, own in self.sites.items()}
        return train_sites(frames, self.label, self.sites, ledger, **self.options)


def plan_training(spark: SparkSession, document: str | dict, providers: DataFrame, catalogue: Catalogue | None = None, sizes: dict[str, int] | None = None) -> TrainPlan:
    """Reads the document, finds the workers that offer what it requires and deals the columns to them.

    providers: (provider, kind, static, dynamic, updated_at) as the information service gives them. Attributes whose entry names a
    site stay there, and every such site must be among the providers; the others are dealt to the workers found, in turn or by `sizes`.
    Workers are ranked by their free capacity, ties by name. A document that asks for more workers than there are is refused, as is one without workers for a
    private training.
    """
    doc = parse_document(document)
    params = dict(doc.get("params") or {})
    wanted, assign, private = params.pop("workers", 0), params.pop("assign", "round_robin"), params.pop("private", False)
    if issues := validate(catalogue or Catalogue.load(), {**doc, "params": params}):
        raise InvalidDocument("; ".join(issues))
    if not doc.get("source"):
        raise InvalidDocument("source: needed")
    source = DataSource(doc["source"]["name"], doc["source"].get("format", "parquet"), doc["source"]["location"], doc["source"].get("options") or {})
    df = open_source(spark, source)
    label = df.columns[doc["label"]] if isinstance(doc["label"], int) else doc["label"]
    given = doc.get("attributes")
    specs = [AttributeSpec(a["name"], a["kind"], a.get("site", "local")) for a in given] if given else infer_attributes(df, label)
    if missing := [s.name for s in specs if s.name not in df.columns]:
        raise InvalidDocument(f"attributes: {missing} are not in the source")
    found = {}
    if wanted:
        best = match(providers.withColumn("capacity", F.coalesce(F.col("dynamic")["free"], F.lit(0.0))), doc.get("requires") or "kind = 'worker'", "capacity DESC, provider", wanted)
        found = {r["provider"]: r["static"].get("location", "") for r in best.collect()}  # at most the workers asked for
        if len(found) < wanted:
            raise InvalidDocument(f"requires: {wanted} workers asked for, {len(found)} found")
    pinned = [s for s in specs if s.site != "local"]
    sites = assign_attributes(pinned, 0, "pinned")
    if sites:
        known = {r["provider"]: r["static"].get("location", "") for r in providers.where(F.col("provider").isin(*sites)).collect()}  # the sites named
        if unknown := sorted(sites.keys() - known.keys()):
            raise InvalidDocument(f"attributes: no provider {unknown}")
        found |= known
    free = [s for s in specs if s.site == "local"]
    names = [n for n in found if n not in sites] or list(found)
    if free and names:
        for slot, own in assign_attributes(free, len(names), assign, sizes).items():
            sites.setdefault(names[int(slot.removeprefix("site"))], []).extend(own)
    if private and not sites:
        raise InvalidDocument("private: needs workers or sites")
    options = params if private or not sites else {**params, "workers": len(sites), "assign": assign}
    return TrainPlan(source, label, tuple(specs), sites, {n: found[n] for n in sites}, private, options)
