"""crowdgraph: Spark-native entity resolution with noisy crowd answers."""
