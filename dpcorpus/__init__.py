"""dpcorpus: differentially private corpus analytics on Spark.

Import the part you need (``dpcorpus.privacy.histogram``, ``dpcorpus.vocab``,
``dpcorpus.lm``, ``dpcorpus.audit`` ...); importing the package has no side effect.
"""

__version__ = "0.1.0"
