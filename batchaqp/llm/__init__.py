"""Training-data operators. Nothing outside this folder (but corpus_pipeline.py and __spark_entry__.py) imports it."""
