"""Configuration of a harvest."""

from __future__ import annotations

from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession

ERROR_PHRASES = ("no results", "no matches", "nothing found", "not found", "0 records", "did not match")


@dataclass(frozen=True)
class HarvestConfig:
    """Inputs of a run.

    sites: allowed hosts (empty: all); explicit_entries: (label, values) known at the start; match_k: sets a label may
    match; waves: rounds of submit, analyse and learn from failures within an epoch, over which max_submissions of a form
    are spread; analyse: read the answers (otherwise known hits decide); feedback: blamed values count less in the next
    wave; nav_depth: links of answers that are followed; expand_learned: learned values query the sources again;
    hash_chunk: answers counted in one task; deadline_s: end of the run (none by default), forms left over are reported.
    """

    sites: tuple[str, ...] = ()
    explicit_entries: tuple[tuple[str, tuple[str, ...]], ...] = ()
    match_threshold: float = 0.75
    max_submissions: int = 100
    min_elements: int = 3
    scorer: str = "min"
    min_score: float = 0.6
    max_label_words: int = 6
    nav_depth: int = 1
    dir_limit: int = 50
    hash_threshold: int = 5
    error_phrases: tuple[str, ...] = ERROR_PHRASES
    learn: bool = True
    include_ignored: bool = True
    max_epochs: int = 4
    deadline_s: float | None = None
    match_k: int = 1
    waves: int = 1
    analyse: bool = True
    feedback: bool = True
    expand_learned: bool = True
    exclude_finite_from_score: bool = False
    hash_chunk: int = 10_000
    seed: int = 0
    block_model: str = "word_block"
    block_norm: str = "words"
    move_cost: float = 0.25
    grade_policy: str = "rank"
    extra: dict = field(default_factory=dict, compare=False)

    def frame(self, spark: SparkSession) -> DataFrame:
        """One row that echoes the run's settings as text."""
        d = {k: str(v) for k, v in asdict(self).items() if k != "extra"}
        return spark.createDataFrame([tuple(d.values())], ", ".join(f"{k} string" for k in d))
