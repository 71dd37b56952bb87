"""Queries of the training-data operators, and SQL for those that SQL can express."""

from partflow.llm.exact_dedup import OP8_SQL, op8_content_sort
from partflow.llm.kneser_ney import op2_kneser_ney
from partflow.llm.language_id import op7_evidence_fusion, page_languages
from partflow.llm.mixture import op10_curriculum
from partflow.llm.packing import op5_binary_packing
from partflow.llm.secret_scan import op9_secret_ledger
from partflow.llm.simhash_dedup import op3_deletion_variants
from partflow.llm.substring_dedup import op4_prefix_free_parse
from partflow.llm.vector_topk import OP6_SQL, op6_block_topk
from partflow.llm.warc_convert import op1_arc_to_warc

QUERIES = {
    "op1_arc_to_warc": op1_arc_to_warc,
    "op2_kneser_ney": op2_kneser_ney,
    "op3_deletion_variants": op3_deletion_variants,
    "op4_prefix_free_parse": op4_prefix_free_parse,
    "op5_binary_packing": op5_binary_packing,
    "op6_block_topk": op6_block_topk,
    "op7_evidence_fusion": op7_evidence_fusion,
    "op8_content_sort": op8_content_sort,
    "op9_secret_ledger": op9_secret_ledger,
    "op10_curriculum": op10_curriculum,
    "page_languages": page_languages,
}
ORACLE_SQL = {"op6_block_topk": OP6_SQL, "op8_content_sort": OP8_SQL}
