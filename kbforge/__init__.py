"""kbforge: build, curate and serve a knowledge base with Spark DataFrames."""
