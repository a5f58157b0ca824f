"""switchlab: analysis and token labelling of code-switched text on Spark."""
