"""Mining of maximal itemsets that are frequent with a required probability in uncertain transaction tables."""
