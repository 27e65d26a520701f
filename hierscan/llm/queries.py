"""The registered queries of the corpus operators and, where SQL can express them, their SQL."""

from hierscan.llm.chat_format import OP10_SQL, op10_chat_format
from hierscan.llm.decontaminate import OP3_SQL, op3_wu_manber
from hierscan.llm.language_id import op8_ftrl_langid
from hierscan.llm.license_scan import OP6_SQL, op6_license_scan
from hierscan.llm.near_dup import op4_anchor_simhash
from hierscan.llm.packing import op5_best_two_fit
from hierscan.llm.quality_rules import op9_line_cleaning
from hierscan.llm.site_quality import op1_site_posterior
from hierscan.llm.toxicity import op7_toxic_segments
from hierscan.llm.warc import OP2_SQL, op2_warc_archive

QUERIES = {
    "op1_site_posterior": op1_site_posterior,
    "op2_warc_archive": op2_warc_archive,
    "op3_wu_manber": op3_wu_manber,
    "op4_anchor_simhash": op4_anchor_simhash,
    "op5_best_two_fit": op5_best_two_fit,
    "op6_license_scan": op6_license_scan,
    "op7_toxic_segments": op7_toxic_segments,
    "op8_ftrl_langid": op8_ftrl_langid,
    "op9_line_cleaning": op9_line_cleaning,
    "op10_chat_format": op10_chat_format,
}

SQL: dict[str, str] = {
    "op2_warc_archive": OP2_SQL,
    "op3_wu_manber": OP3_SQL,
    "op6_license_scan": OP6_SQL,
    "op10_chat_format": OP10_SQL,
}
