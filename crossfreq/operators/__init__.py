"""Mining calls, the algebra on their results, and relational operators on itemset tables."""
