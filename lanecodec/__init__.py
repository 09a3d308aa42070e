"""Integer-sequence compression on Spark, with training-data operators in ``lanecodec.llm``."""

__version__ = "0.1.0"
