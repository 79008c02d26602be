"""The whole labeler behind one object."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from rolegraph.graph.keys import FOUR_CUES, syntactic_key
from rolegraph.partition.agglomerate import agglomerate
from rolegraph.partition.baseline import syntactic_baseline
from rolegraph.partition.bayes import bayes_cluster
from rolegraph.partition.labels import label_instances
from rolegraph.partition.propagate import propagate
from rolegraph.partition.single_layer import single_layer
from rolegraph.partition.thresholds import ThresholdSchedule


@dataclass
class RoleInducer:
    """method: agglomerative, propagation, baseline, single_layer, bayes or initial."""

    method: str = "agglomerative"
    similarity: str = "cosine"
    cues: tuple[str, ...] = FOUR_CUES
    schedule: ThresholdSchedule = field(default_factory=ThresholdSchedule)
    options: dict = field(default_factory=dict)

    def assign(self, instances: DataFrame) -> DataFrame:
        keyed = syntactic_key(instances, self.cues)
        if self.method == "agglomerative":
            return agglomerate(keyed, similarity=self.similarity, schedule=self.schedule, **self.options)
        if self.method == "propagation":
            return propagate(keyed, similarity=self.similarity, schedule=self.schedule, **self.options)
        if self.method == "baseline":
            return syntactic_baseline(keyed, **self.options)
        if self.method == "single_layer":
            return single_layer(keyed, **self.options)
        if self.method == "bayes":
            return bayes_cluster(keyed, **self.options)
        return keyed

    def fit_assign(self, sentences: DataFrame) -> DataFrame:
        """Parsed sentences to labelled instances."""
        from rolegraph.prep.arguments import identify_arguments
        from rolegraph.prep.normalise import normalise_tokens

        return label_instances(self.assign(identify_arguments(normalise_tokens(sentences))))
