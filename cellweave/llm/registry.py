"""The queries of this subpackage, and DuckDB SQL for those that SQL can express."""

from __future__ import annotations

from cellweave.llm.fingerprints import op6_fingerprints
from cellweave.llm.language_id import op1_language_id
from cellweave.llm.line_dedup import op4_line_dedup
from cellweave.llm.metric_search import OP8_SQL, op8_metric_search
from cellweave.llm.ngram_join import op10_ngram_join
from cellweave.llm.pii import op9_pii
from cellweave.llm.passage_dedup import op5_passage_dedup
from cellweave.llm.piece_sampling import op7_piece_sampling
from cellweave.llm.source_mix import OP3_SQL, op3_source_mix
from cellweave.llm.token_counts import op2_token_counts


def pipeline(spark, sf_dir: str):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    return {
        "op1_language_id": op1_language_id,
        "op2_token_counts": op2_token_counts,
        "op3_source_mix": op3_source_mix,
        "op4_line_dedup": op4_line_dedup,
        "op5_passage_dedup": op5_passage_dedup,
        "op6_fingerprints": op6_fingerprints,
        "op7_piece_sampling": op7_piece_sampling,
        "op8_metric_search": op8_metric_search,
        "op9_pii": op9_pii,
        "op10_ngram_join": op10_ngram_join,
        "pipeline": pipeline,
    }


def oracle_sql() -> dict[str, str]:
    return {"op3_source_mix": OP3_SQL, "op8_metric_search": OP8_SQL}
