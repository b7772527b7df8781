"""wideappeal: choose few products that appeal to many dissimilar customers, on Spark."""
