"""The ten corpus queries of this subpackage, and SQL for those that SQL can express."""

from __future__ import annotations

from coaccess.llm.bpe import op3_bpe_round_trip
from coaccess.llm.embed_dedup import OP9_SQL, op9_embedding_near_dedup
from coaccess.llm.langid import op1_language_id
from coaccess.llm.line_dedup import OP2_SQL, op2_line_dedup
from coaccess.llm.mixing import op7_mixing
from coaccess.llm.ngram_join import OP10_SQL, op10_ngram_join
from coaccess.llm.order_minhash import op4_order_minhash
from coaccess.llm.pii import op5_personal_data
from coaccess.llm.secret_scan import op6_secret_scan
from coaccess.llm.token_counts import op8_token_counts

QUERIES = {f.__name__: f for f in (op1_language_id, op2_line_dedup, op3_bpe_round_trip, op4_order_minhash, op5_personal_data, op6_secret_scan, op7_mixing, op8_token_counts, op9_embedding_near_dedup, op10_ngram_join)}
ORACLES: dict = {"op2_line_dedup": OP2_SQL, "op9_embedding_near_dedup": OP9_SQL, "op10_ngram_join": OP10_SQL}
