"""gridknn: exact K-nearest-neighbour joins on Spark, by grid order, scheduled block joins and reduced distances."""
