"""The stream reservoir in Java, for streams most of whose points are of held keys.

The driver compiles it with the compiler that Spark generates code with and adds it to the jars of the session, so that all tasks of a job draw alike. It has the law of
``StreamReservoir``; its draws are others.
"""

from __future__ import annotations

import os
import tempfile
import threading
import zipfile

from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

from subsetsum.kernels.reservoir import seeded

SOURCE = r"""package subsetsum;

public final class StreamKernel implements org.apache.spark.api.java.function.MapPartitionsFunction {
    private final long k, seed;
    private final int runs, size;

    public StreamKernel(String given) {
        String[] parts = given.split(",");
        this.k = Long.parseLong(parts[0]);
        this.runs = Integer.parseInt(parts[1]);
        this.size = Integer.parseInt(parts[2]);
        this.seed = Long.parseLong(parts[3]);
    }

    public java.util.Iterator call(java.util.Iterator input) {
        return new Taken(input, (int) this.k, this.runs, this.size, this.seed);
    }

    /* Rows (node, block, codes, weights), those of a node and block together and in order, to rows (node, run, code, adjusted, is_large, tau). */
    public static final class Taken implements java.util.Iterator {
        private final java.util.Iterator input;
        private final int k, runs, size;
        private final long seed;
        private final java.util.ArrayDeque out = new java.util.ArrayDeque();
        private Reservoir[] held;
        private String node;
        private int block;

        public Taken(java.util.Iterator input, int k, int runs, int size, long seed) {
            this.input = input;
            this.k = k;
            this.runs = runs;
            this.size = size;
            this.seed = seed;
        }

        public boolean hasNext() {
            while (this.out.isEmpty()) {
                if (!this.input.hasNext()) {
                    if (this.held == null) return false;
                    this.emit();
                    this.held = null;
                    continue;
                }
                org.apache.spark.sql.Row row = (org.apache.spark.sql.Row) this.input.next();
                String node = row.getString(0);
                int block = row.getInt(1);
                if (this.held == null || block != this.block || !java.util.Objects.equals(node, this.node)) {
                    if (this.held != null) this.emit();
                    this.node = node;
                    this.block = block;
                    int from = block * this.size, to = Math.min(this.runs, from + this.size);
                    this.held = new Reservoir[to - from];
                    long own = this.seed;
                    String name = String.valueOf(node);
                    for (int i = 0; i < name.length(); i++) own = Reservoir.mixed(own + name.charAt(i) + 1);
                    for (int r = from; r < to; r++) this.held[r - from] = new Reservoir(this.k, Reservoir.mixed(own + 0x632BE59BD9B4E019L * (r + 1)));
                }
                java.nio.LongBuffer codes = java.nio.ByteBuffer.wrap((byte[]) row.get(2)).order(java.nio.ByteOrder.LITTLE_ENDIAN).asLongBuffer();
                java.nio.DoubleBuffer weights = java.nio.ByteBuffer.wrap((byte[]) row.get(3)).order(java.nio.ByteOrder.LITTLE_ENDIAN).asDoubleBuffer();
                long[] keys = new long[codes.remaining()];
                double[] ws = new double[weights.remaining()];
                codes.get(keys);
                weights.get(ws);
                for (int r = 0; r < this.held.length; r++) this.held[r].take(keys, ws);
            }
            return true;
        }

        private void emit() {
            for (int r = 0; r < this.held.length; r++) this.held[r].items(this.node, this.block * this.size + r, this.out);
        }

        public Object next() {
            if (!this.hasNext()) throw new java.util.NoSuchElementException();
            return this.out.poll();
        }

        public void remove() {
            throw new UnsupportedOperationException();
        }
    }

    /* Held keys have a slot each, found by an open table. Small slots are at tau; large ones are in a heap by a weight that is theirs or less. */
    public static final class Reservoir {
        private final int k, mask;
        private int s, large, open;
        private double tau;
        private long state;
        private final long[] key;
        private final int[] table, small, at, heap, free, wait;
        private final double[] weight, known;

        public Reservoir(int k, long seed) {
            int size = 8;
            while (size < 4L * (k + 1)) size *= 2;
            this.k = k;
            this.mask = size - 1;
            this.state = seed;
            this.key = new long[k + 1];
            this.table = new int[size];
            this.small = new int[k + 1];
            this.at = new int[k + 1];
            this.heap = new int[k + 1];
            this.free = new int[k + 1];
            this.wait = new int[k + 1];
            this.weight = new double[k + 1];
            this.known = new double[k + 1];
            java.util.Arrays.fill(this.table, -1);
            for (int i = k; i >= 0; i--) this.free[this.open++] = i;
        }

        static long mixed(long z) {
            z = (z ^ (z >>> 30)) * 0xBF58476D1CE4E5B9L;
            z = (z ^ (z >>> 27)) * 0x94D049BB133111EBL;
            return z ^ (z >>> 31);
        }

        private double draw() {
            this.state += 0x9E3779B97F4A7C15L;
            return (mixed(this.state) >>> 11) * 1.1102230246251565E-16;
        }

        private int home(long key) {
            long z = key * 0x9E3779B97F4A7C15L;
            return (int) (z ^ (z >>> 32)) & this.mask;
        }

        /* Place in the table of a key, or of the gap where it would be. */
        private int find(long key) {
            int i = this.home(key);
            while (this.table[i] >= 0 && this.key[this.table[i]] != key) i = (i + 1) & this.mask;
            return i;
        }

        private void forget(int slot) {
            int i = this.find(this.key[slot]), j = i;
            this.table[i] = -1;
            while (true) {
                j = (j + 1) & this.mask;
                if (this.table[j] < 0) return;
                int h = this.home(this.key[this.table[j]]);
                if (((j - h) & this.mask) >= ((j - i) & this.mask)) {
                    this.table[i] = this.table[j];
                    this.table[j] = -1;
                    i = j;
                }
            }
        }

        private void down(int i) {
            int slot = this.heap[i];
            while (true) {
                int c = 2 * i + 1;
                if (c >= this.large) break;
                if (c + 1 < this.large && this.known[this.heap[c + 1]] < this.known[this.heap[c]]) c++;
                if (this.known[this.heap[c]] >= this.known[slot]) break;
                this.heap[i] = this.heap[c];
                i = c;
            }
            this.heap[i] = slot;
        }

        private void push(int slot, double w) {
            this.weight[slot] = w;
            this.known[slot] = w;
            this.at[slot] = -1;
            int i = this.large++;
            while (i > 0 && this.known[this.heap[(i - 1) / 2]] > w) {
                this.heap[i] = this.heap[(i - 1) / 2];
                i = (i - 1) / 2;
            }
            this.heap[i] = slot;
        }

        /* The smallest large weight, after what has grown is put right. */
        private double smallest() {
            while (this.large > 0) {
                int slot = this.heap[0];
                if (this.known[slot] == this.weight[slot]) return this.known[slot];
                this.known[slot] = this.weight[slot];
                this.down(0);
            }
            return Double.POSITIVE_INFINITY;
        }

        private void leaveSmall(int place) {
            int last = this.small[--this.s];
            this.small[place] = last;
            this.at[last] = place;
        }

        private void settle() {
            int n = this.s, fallen = 0, gone = -1;
            int[] wait = this.wait;
            double mass = this.tau * n;
            while (this.large > 0) {
                double low = this.smallest();
                if (n >= 2 && low * (n - 1) >= mass) break;
                wait[fallen++] = this.heap[0];
                this.heap[0] = this.heap[--this.large];
                if (this.large > 0) this.down(0);
                n++;
                mass += low;
            }
            double up = mass / (n - 1), u = this.draw();
            int skip = -1;
            for (int i = fallen - 1; i >= 0 && skip < 0; i--) {
                u -= 1 - this.weight[wait[i]] / up;
                if (u < 0) skip = i;
            }
            if (skip < 0 && this.s == 0) skip = 0;
            if (skip >= 0) gone = wait[skip];
            else {
                double share = this.s * Math.max(0.0, 1 - this.tau / up);
                int i = Math.min(share > 0 ? (int) (u / share * this.s) : 0, this.s - 1);
                gone = this.small[i];
                this.leaveSmall(i);
            }
            this.forget(gone);
            this.free[this.open++] = gone;
            for (int i = 0; i < fallen; i++) {
                if (i == skip) continue;
                this.at[wait[i]] = this.s;
                this.small[this.s++] = wait[i];
            }
            this.tau = up;
        }

        public void take(long[] keys, double[] weights) {
            double low = this.smallest();
            for (int p = 0; p < keys.length; p++) {
                double w = weights[p];
                if (!(w > 0)) continue;
                long key = keys[p];
                int place = this.find(key), slot = this.table[place];
                if (slot >= 0) {
                    if (this.at[slot] < 0) this.weight[slot] += w;
                    else {
                        this.leaveSmall(this.at[slot]);
                        this.push(slot, this.tau + w);
                        low = Math.min(low, this.tau + w);
                    }
                    continue;
                }
                if (this.s > 0 && w <= this.tau && this.s + this.large >= this.k) {
                    double up = this.tau + w / this.s;
                    if (up > low) low = this.smallest();
                    if (up <= low) {
                        double u = this.draw() * up;
                        this.tau = up;
                        if (u < w) {
                            /* It stays, in the place of any small key. */
                            slot = this.small[Math.min((int) (u / w * this.s), this.s - 1)];
                            this.forget(slot);
                            this.key[slot] = key;
                            this.table[this.find(key)] = slot;
                        }
                        continue;
                    }
                }
                slot = this.free[--this.open];
                this.key[slot] = key;
                this.table[place] = slot;
                this.push(slot, w);
                if (this.s + this.large > this.k) this.settle();
                low = this.smallest();
            }
        }

        void items(String node, int run, java.util.ArrayDeque out) {
            for (int i = 0; i < this.large + this.s; i++) {
                boolean sure = i < this.large;
                int slot = sure ? this.heap[i] : this.small[i - this.large];
                double adjusted = sure ? this.weight[slot] : this.tau;
                out.add(org.apache.spark.sql.RowFactory.create(new Object[] {node, Integer.valueOf(run), Long.valueOf(this.key[slot]), Double.valueOf(adjusted), Boolean.valueOf(adjusted > this.tau), Double.valueOf(this.tau)}));
            }
        }
    }
}
"""

_lock = threading.Lock()
#: By application: the class, or None where it can't be compiled.
_classes: dict[str, object] = {}


def _compiled(spark: SparkSession):
    jvm, sc = spark._jvm, spark.sparkContext
    with _lock:
        if sc.applicationId not in _classes:
            try:
                compiler = jvm.org.codehaus.janino.SimpleCompiler()
                compiler.setParentClassLoader(jvm.org.apache.spark.util.Utils.getContextOrSparkClassLoader())
                compiler.cook(SOURCE)
                path = f"{tempfile.mkdtemp(prefix='kernel-')}/subsetsum-kernel-{os.getpid()}.jar"
                with zipfile.ZipFile(path, "w") as jar:
                    for name, code in compiler.getBytecodes().items():
                        jar.writestr(f"{name.replace('.', '/')}.class", bytes(code))
                sc._jsc.addJar(path)
                urls = sc._gateway.new_array(jvm.java.net.URL, 1)
                urls[0] = jvm.java.io.File(path).toURI().toURL()
                loader = jvm.java.net.URLClassLoader(urls, jvm.org.apache.spark.util.Utils.getContextOrSparkClassLoader())
                _classes[sc.applicationId] = loader.loadClass("subsetsum.StreamKernel")
            except (Py4JError, TypeError):
                _classes[sc.applicationId] = None
        return _classes[sc.applicationId]


def streams(rows: DataFrame, k: int, runs: int, size: int, seed: object, schema: StructType) -> DataFrame | None:
    """Rows (node, block, codes, weights), in order within node and block, through ``size`` reservoirs a block; None where the kernel is not to be had."""
    spark = rows.sparkSession
    kernel = _compiled(spark)
    if kernel is None:
        return None
    given = spark.sparkContext._gateway.new_array(spark._jvm.Object, 1)
    given[0] = f"{k},{runs},{size},{seeded(seed, 'java').getrandbits(62)}"
    taken = kernel.getConstructors()[0].newInstance(given)
    encoder = spark._jvm.org.apache.spark.sql.Encoders.row(spark._jsparkSession.parseDataType(schema.json()))
    return DataFrame(rows._jdf.mapPartitions(taken, encoder).toDF(), spark)
