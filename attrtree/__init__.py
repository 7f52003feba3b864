"""A Spark-native engine for column-partitioned decision trees and the jobs that train them."""
