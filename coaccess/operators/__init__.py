"""The methods: statistics, partitioning, stores, access policies, trainers, measures."""
