"""autok: automatic choice of the number of k-means clusters on massive data."""
