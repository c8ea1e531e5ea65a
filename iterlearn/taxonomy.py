"""Catalogue of the implemented algorithms: task, features, model structure, computation model, collectives, paradigm, function."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: One row per algorithm (name, task, features, computation model, collectives, paradigm, function).
ROWS = (
    ("K-means", "clustering", "vectors", "AllReduce", "allreduce; regroup+allgather; broadcast+reduce; push+pull", "iterative map-collective", "operators.kmeans.kmeans"),
    ("K-means, rotated centroids", "clustering", "vectors", "Rotation", "rotate", "iterative map-collective", "operators.kmeans.block_sums"),
    ("Multi-class logistic regression", "classification", "vectors, words", "Rotation", "regroup; rotate; allgather", "iterative map-collective", "operators.learners.mlr_fit"),
    ("Random forest", "classification", "vectors", "AllReduce", "allreduce", "iterative map-collective", "operators.learners.rf_fit"),
    ("Support vector machine", "classification, regression", "vectors", "AllReduce", "allgather", "iterative map-collective", "operators.learners.svm_gathered"),
    ("Neural network", "classification", "vectors", "AllReduce", "allreduce", "iterative map-collective", "operators.learners.mlp_fit"),
    ("Latent Dirichlet allocation", "structure learning", "sparse vectors, bag of words", "Rotation", "rotate; allreduce", "iterative map-collective", "operators.latent.lda_gibbs"),
    ("Matrix factorisation", "structure learning", "irregular sparse matrix", "Rotation", "rotate", "iterative map-collective", "operators.factorise.sgd"),
    ("Alternating least squares", "structure learning", "irregular sparse matrix", "AllReduce", "allreduce", "iterative map-collective", "operators.factorise.als"),
    ("Coordinate descent factorisation", "structure learning", "irregular sparse matrix", "AllReduce", "allreduce", "iterative map-collective", "operators.factorise.ccd"),
    ("Multi-dimensional scaling", "dimension reduction", "vectors", "AllReduce", "allgather; allreduce", "iterative map-collective", "operators.latent.mds"),
    ("Sub-graph mining", "graph", "graph, template", "Rotation", "rotate", "graph, point-to-point", "operators.graph.colour_count"),
    ("Force-directed drawing", "graph", "graph", "AllReduce", "allgather; allreduce", "graph, point-to-point", "operators.graph.force_layout"),
    ("SVD", "dimension reduction", "vectors", "AllReduce", "allreduce", "map-reduce", "operators.linalg.svd"),
    ("PCA", "dimension reduction", "vectors", "AllReduce", "allreduce", "map-reduce", "operators.linalg.pca"),
    ("QR", "linear algebra", "tall matrix", "AllReduce", "allreduce", "map-reduce", "operators.linalg.qr"),
    ("Cholesky", "linear algebra", "symmetric matrix", "AllReduce", "push+pull", "iterative map-collective", "operators.linalg.cholesky"),
    ("Linear regression", "regression", "vectors", "AllReduce", "allreduce", "map-reduce", "operators.linalg.linreg"),
    ("Gaussian mixture EM", "clustering", "vectors", "AllReduce", "allreduce", "iterative map-collective", "operators.latent.gmm_em"),
    ("Multivariate outliers", "outlier detection", "numeric columns", "AllReduce", "allreduce", "map-reduce", "operators.mining.outliers_mv"),
    ("Univariate outliers", "outlier detection", "numeric columns", "AllReduce", "allreduce", "map-reduce", "operators.mining.outliers_uv"),
    ("Association rules", "pattern mining", "transactions", "AllReduce", "regroup", "map-reduce", "operators.mining.assoc_rules"),
    ("Factorisation machine", "regression", "vectors", "AllReduce", "allreduce", "iterative map-collective", "operators.learners.fm_fit"),
    ("Kernel matrix", "kernel method", "vectors", "AllReduce", "allgather", "map-only", "operators.learners.kernel_matrix"),
    ("Metropolis-Hastings", "sampling", "density", "Asynchronous", "none", "map-only", "operators.latent.metropolis"),
    ("Online K-means", "clustering", "vectors", "AllReduce", "allreduce", "streaming", "streaming.online_kmeans"),
)


def taxonomy(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(list(ROWS), "algorithm string, task string, features string, model string, collective string, paradigm string, function string")
