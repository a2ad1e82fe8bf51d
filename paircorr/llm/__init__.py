"""Training-data operators: scoring, deduplication, extraction, decontamination and tokenising.

Nothing outside this folder imports it; ``__spark_entry__`` adds its queries when it is present.
"""
