"""Training-data operators: ten operators on documents, benchmarks and conversations.

Nothing outside this folder imports it; ``registry`` lists the queries it adds.
"""
