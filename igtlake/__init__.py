"""igtlake: interlinear-text lake on Spark. Sub-packages are imported on demand."""
