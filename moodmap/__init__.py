"""moodmap: lexicon sentiment and regional mood on Spark DataFrames."""
