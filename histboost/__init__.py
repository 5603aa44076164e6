"""histboost: learning-to-rank with boosted shallow regression trees grown from mergeable histograms, on Spark."""
