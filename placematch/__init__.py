"""Place-name deduplication on Spark: language models of names, edit-aware matching, and the operators around them."""
