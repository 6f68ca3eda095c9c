"""Quality-aware focused-crawl analytics on Spark DataFrames."""
