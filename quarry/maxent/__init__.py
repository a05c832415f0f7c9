"""Maximum-entropy counts of word-sets from the counts of their small subsets; NumPy, a batch of word-sets at a time."""
