"""The registered queries of this subpackage and their SQL."""

from tessella.llm.decontaminate import op7_benchmark_index
from tessella.llm.jaccard import op5_ngram_jaccard
from tessella.llm.licenses import OP6_SQL, op6_license_rules
from tessella.llm.media import op10_media_tiles
from tessella.llm.mixing import OP8_SQL, op8_source_mix
from tessella.llm.ngram_trie import op2_ngram_trie
from tessella.llm.quality import op3_quality_trees
from tessella.llm.token_files import op4_token_files
from tessella.llm.toxicity import op9_toxicity_ordinal
from tessella.llm.warc import OP1_SQL, op1_warc_roundtrip

QUERIES = {
    f.__name__: f
    for f in (op1_warc_roundtrip, op2_ngram_trie, op3_quality_trees, op4_token_files, op5_ngram_jaccard, op6_license_rules, op7_benchmark_index, op8_source_mix, op9_toxicity_ordinal, op10_media_tiles)
}
ORACLES = {"op1_warc_roundtrip": OP1_SQL, "op6_license_rules": OP6_SQL, "op8_source_mix": OP8_SQL}
