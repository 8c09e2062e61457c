"""hyperrel: a Spark-native engine for is-a relations in web-scale text."""
