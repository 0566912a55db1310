"""Window hashes and the kernels that find matching windows."""
