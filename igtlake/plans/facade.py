"""One object for the whole way from files to search."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.mint import dedup
from ..operators import concepts, evaluate, export, extract, langlink, search
from ..sources import corpus
from ..sources.workspace import Workspace


class IGTLake:
    """Lazy but for ``resolve`` and ``search``, which give small results."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.dir = spark, sf_dir
        self._rows: DataFrame | None = None
        self._indexes: dict[tuple[str, ...], search.Index] = {}

    def corpus(self, kind: str = "rendered") -> DataFrame:
        return corpus.typeset(self.spark, self.dir) if kind == "rendered" else corpus.natural_triples(self.spark, self.dir)

    def ledger(self, options: extract.ExtractOptions = extract.ExtractOptions()) -> DataFrame:
        return extract.judge(self.corpus(), options)

    def enriched(self, *, unique: bool = True) -> DataFrame:
        """Examples with language, category labels, concepts and ancestors."""
        rows = langlink.link_languages(self.extract(unique=False), corpus.books(self.spark, self.dir), langlink.catalogue(self.spark, self.dir))
        rows = Workspace(self.spark, "facade").keep(rows, "linked")
        found = concepts.drop_mentions(concepts.recognise(rows, concepts.gazetteer(self.spark, self.dir)))
        closure = concepts.prune_ancestors(concepts.superclass_closure(self.spark, concepts.edges(self.spark, self.dir), found.select("concept")))
        out = export.enrich(rows, langlink.catalogue(self.spark, self.dir), found, closure, corpus.books(self.spark, self.dir))
        return dedup(out) if unique else out

    def extract(self, options: extract.ExtractOptions = extract.ExtractOptions(), *, unique: bool = True) -> DataFrame:
        return extract.extract_examples(self.corpus(), options, unique=unique)

    def link(self, options: langlink.LinkOptions = langlink.LinkOptions(), *, unique: bool = True) -> DataFrame:
        return langlink.link_languages(self.extract(unique=unique), corpus.books(self.spark, self.dir), langlink.catalogue(self.spark, self.dir), options)

    def concepts(self, options: concepts.ConceptOptions = concepts.ConceptOptions()) -> DataFrame:
        return concepts.concept_links(self.spark, self.extract(unique=False), concepts.gazetteer(self.spark, self.dir), concepts.edges(self.spark, self.dir), options)

    def export(self, fmt: str) -> DataFrame:
        makers = {"json": export.to_plain_json, "ldjson": export.to_linked_json, "html": export.to_html, "quads": lambda u: export.quads_to_text(export.to_quads(u))}
        return makers[fmt](self.enriched())

    def resolve(self, book: str, utt_id: str | None = None, ending: str = "") -> DataFrame:
        rows = self.enriched()
        return export.resolve_book(rows, book, ending) if utt_id is None else export.resolve_utterance(rows, book, utt_id, ending)

    def search(self, request: search.SearchRequest, fields: tuple[str, ...] = ("source_line", "translation")) -> search.SearchResult:
        """The index is stored on first use; an example's key is its book and ID, as IDs repeat between books."""
        if self._rows is None:
            ws = Workspace(self.spark, "search")
            self._rows = ws.keep(self.enriched().withColumn("key", F.concat_ws("/", "book", "utt_id")).withColumnRenamed("key", "id"), "rows")
        if fields not in self._indexes:
            self._indexes[fields] = search.write_index(search.build_index(self._rows, "id", list(fields)), Workspace(self.spark, "search"))
        return search.run_search(self._indexes[fields], self._rows, "id", request)

    def evaluate(self) -> DataFrame:
        return evaluate.retrieval_summary(self.ledger())
