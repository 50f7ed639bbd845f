"""topicharvest: topic-directed acquisition and hypertext mining on Spark DataFrames."""
