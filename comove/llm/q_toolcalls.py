"""op5: every conversation's calls, linked, ordered, validated and serialised."""

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from comove.llm import toolcalls
from comove.llm.common import table

#: Schemas of the two tools that conversations call.
PROMPT = {"type": "object", "required": ["prompt", "turn"], "additionalProperties": False, "properties": {"prompt": {"type": "string", "minLength": 1, "maxLength": 100_000}, "turn": {"type": "integer", "minimum": 0}}}
SCHEMAS = {"user": PROMPT, "system": PROMPT}


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    calls, results = toolcalls.from_conversations(table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text"))
    found = toolcalls.format_calls(calls, results, SCHEMAS)
    return found.select("conv_id", "call_id", "turn", "name", "order_no", "status", "n_errors", "n_calls", "n_results", F.sha2("json", 256).alias("json_sha256"))
