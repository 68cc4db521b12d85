"""The queries of this subpackage and their SQL."""

from structpack.llm import attention_scores, chat_layouts, collision_projections, entropy_secrets, line_windows, quality_lines, simhash_grid, source_mix, swap_packing, zip_archives

MODULES = {
    "op1_simhash_grid": simhash_grid,
    "op2_collision_projections": collision_projections,
    "op3_line_windows": line_windows,
    "op4_quality_lines": quality_lines,
    "op5_chat_layouts": chat_layouts,
    "op6_attention_scores": attention_scores,
    "op7_entropy_secrets": entropy_secrets,
    "op8_source_mix": source_mix,
    "op9_zip_archives": zip_archives,
    "op10_swap_packing": swap_packing,
}
QUERIES = {name: m.query for name, m in MODULES.items()}
SQL = {name: m.SQL for name, m in MODULES.items() if hasattr(m, "SQL")}
# what the tables don't show by themselves: near copies among embeddings
QUERIES["near_embeddings_perturbed"], SQL["near_embeddings_perturbed"] = collision_projections.perturbed_query, collision_projections.PERTURBED_SQL
# bins have no one right answer: what any right one holds does
QUERIES["packing_cover"], SQL["packing_cover"] = swap_packing.cover, swap_packing.COVER_SQL
